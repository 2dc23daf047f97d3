"""Feed definitions: source, extractor, typed fields with roles, sink, time partition and chunk policy."""

from __future__ import annotations

import json
import re
from dataclasses import asdict, dataclass, field

from pyspark.sql import types as T

from blocktrail.functions.keys import check_indexable

ROLES = ("primary", "indexed", "plain")


_NAMED = {"tinyint": T.ByteType, "smallint": T.ShortType, "int": T.IntegerType, "integer": T.IntegerType, "bigint": T.LongType, "long": T.LongType, "float": T.FloatType, "double": T.DoubleType, "boolean": T.BooleanType, "string": T.StringType, "binary": T.BinaryType, "date": T.DateType, "timestamp": T.TimestampType, "timestamp_ntz": T.TimestampNTZType, "variant": T.VariantType}


def data_type(text: str) -> T.DataType:
    """A type by its name; without a session, so that feeds can be declared anywhere."""
    text = text.strip().lower()
    if text in _NAMED:
        return _NAMED[text]()
    if m := re.fullmatch(r"decimal\((\d+)\s*,\s*(\d+)\)", text):
        return T.DecimalType(int(m[1]), int(m[2]))
    if m := re.fullmatch(r"array<(.+)>", text):
        return T.ArrayType(data_type(m[1]))
    if m := re.fullmatch(r"map<([^,]+),(.+)>", text):
        return T.MapType(data_type(m[1]), data_type(m[2]))
    return T.DataType.fromDDL(text)


@dataclass(frozen=True)
class Field:
    name: str
    type: str
    role: str = "plain"
    path: str | None = None  # JSON path of a promoted element

    def __post_init__(self):
        if self.role not in ROLES:
            raise ValueError(f"unknown role {self.role} of field {self.name}")

    @property
    def data_type(self) -> T.DataType:
        return data_type(self.type)


@dataclass(frozen=True)
class FeedSpec:
    name: str
    fields: list[Field]
    source: str = ""
    extractor: str = "delimited"
    delimiter: str = ","
    pattern: str | None = None
    sink: str = ""
    time_partition: str | None = None
    chunk_rows: int | None = None
    chunk_seconds: int | None = None
    zone: tuple[str, str | None, int] = ("round_robin", None, 1)
    log_parts: int = 1

    def __post_init__(self):
        names = [f.name for f in self.fields]
        if len(set(names)) < len(names):
            raise ValueError("field names must differ")
        if sum(f.role == "primary" for f in self.fields) > 1:
            raise ValueError("one primary field at most")
        for f in self.indexed:
            check_indexable(f.name, f.data_type)

    @property
    def primary(self) -> Field | None:
        return next((f for f in self.fields if f.role == "primary"), None)

    @property
    def indexed(self) -> list[Field]:
        return [f for f in self.fields if f.role == "indexed"]

    @property
    def schema(self) -> T.StructType:
        return T.StructType([T.StructField(f.name, f.data_type) for f in self.fields])

    def to_json(self) -> str:
        return json.dumps(asdict(self), sort_keys=True)

    @classmethod
    def from_json(cls, text: str) -> FeedSpec:
        raw = json.loads(text)
        return cls(**raw | {"fields": [Field(**f) for f in raw["fields"]], "zone": tuple(raw["zone"])})


_HEAD = re.compile(r"^\s*FEED\s+(\w+)\s+READS\s+'([^']*)'(?:\s+(CSV|JSON|REGEX)(?:\s+'([^']*)')?)?\s*\(", re.I)
_FIELD = re.compile(r"^\s*(\w+)\s+([\w(),<> ]+?)(?:\s+(PRIMARY|INDEXED))?(?:\s+FROM\s+'([^']*)')?\s*$", re.I)
_UNITS = {"second": 1, "seconds": 1, "minute": 60, "minutes": 60, "hour": 3600, "hours": 3600}


def parse_feed(text: str) -> FeedSpec:
    """A feed in our own small grammar:

    FEED name READS 'source' [CSV 'delimiter' | JSON | REGEX 'pattern'] (field type [PRIMARY|INDEXED] [FROM '$.path'], ...)
    [WRITES 'sink'] [BY 'yyyy/MM/dd/HH'] [CHUNK n ROWS | CHUNK n MINUTES] [ZONES n HASH column | ZONES n] [LOGS n]
    """
    head = _HEAD.match(text)
    if not head:
        raise ValueError("expected FEED name READS 'source' (...)")
    depth, end = 1, head.end()
    while depth and end < len(text):
        depth += {"(": 1, ")": -1}.get(text[end], 0)
        end += 1
    if depth:
        raise ValueError("field list does not end")
    parts, level, start, body = [], 0, 0, text[head.end() : end - 1]
    for i, c in enumerate(body + ","):
        level += {"(": 1, "<": 1, ")": -1, ">": -1}.get(c, 0)
        if c == "," and level == 0:
            parts.append(body[start:i])
            start = i + 1
    fields = []
    for part in parts:
        m = _FIELD.match(part)
        if not m:
            raise ValueError(f"bad field {part.strip()!r}")
        fields.append(Field(m[1], m[2].strip().lower(), (m[3] or "plain").lower(), m[4]))
    rest = text[end:]

    def clause(pattern: str) -> re.Match | None:
        return re.search(pattern, rest, re.I)

    rows, time, zones, logs = clause(r"CHUNK\s+(\d+)\s+ROWS"), clause(r"CHUNK\s+(\d+)\s+(SECONDS?|MINUTES?|HOURS?)"), clause(r"ZONES\s+(\d+)(?:\s+(HASH|RANGE)\s+(\w+))?"), clause(r"LOGS\s+(\d+)")
    sink, by = clause(r"WRITES\s+'([^']*)'"), clause(r"BY\s+'([^']*)'")
    kind = (head[3] or "csv").lower()
    return FeedSpec(
        head[1], fields, head[2], {"csv": "delimited"}.get(kind, kind), (head[4] or ",") if kind == "csv" else ",", head[4] if kind == "regex" else None, sink[1] if sink else "", by[1] if by else None,
        int(rows[1]) if rows else None, int(time[1]) * _UNITS[time[2].lower()] if time else None,
        ((zones[2] or "round_robin").lower(), zones[3], int(zones[1])) if zones else ("round_robin", None, 1), int(logs[1]) if logs else 1,
    )
