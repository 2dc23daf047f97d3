"""Extractors: lines, delimited, JSON with promotion, patterns, loose attributes; and the inverted, min/max and sketch
summaries that an agent may attach to a chunk."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from blocktrail.spec import FeedSpec


def parse_lines(df: DataFrame, column: str = "value") -> DataFrame:
    """Raw text to one record per non-empty line; a null text has none."""
    return df.withColumn(column, F.explode(F.split(F.col(column), "\r?\n"))).where(F.length(column) > 0)


def extract_delimited(df: DataFrame, spec: FeedSpec, column: str = "value") -> DataFrame:
    """Declared fields by position; a field that cannot be cast is null, missing fields are null."""
    schema = T.StructType([T.StructField(f.name, T.StringType()) for f in spec.fields])
    parsed = F.from_csv(F.col(column), schema.simpleString()[7:-1].replace(":", " "), {"sep": spec.delimiter, "mode": "PERMISSIVE"})
    rest = [c for c in df.columns if c != column]
    return df.withColumn("_p", parsed).select(*rest, *[F.expr(f"try_cast(_p.`{f.name}` AS {f.type})").alias(f.name) for f in spec.fields])


def promote(df: DataFrame, paths: Mapping[str, str], column: str, types: Mapping[str, str] | None = None) -> DataFrame:
    """Elements of a JSON column become top-level, indexable columns; absent or malformed ones are null."""
    out = df
    for name, path in paths.items():
        value = F.get_json_object(column, path)
        out = out.withColumn(name, F.expr(f"try_cast(get_json_object(`{column}`, '{path}') AS {types[name]})") if types and name in types else value)
    return out


def extract_regex(df: DataFrame, column: str, patterns: Mapping[str, str]) -> DataFrame:
    """Columns by the first group of each pattern; empty text where it does not match."""
    return df.withColumns({name: F.regexp_extract(column, pattern, 1) for name, pattern in patterns.items()})


def extract_pattern(df: DataFrame, spec: FeedSpec, column: str = "value") -> DataFrame:
    """Declared fields from the groups of the feed's one pattern, in order; a line that does not match, or a group that
    cannot be cast, gives nulls."""
    rest = [c for c in df.columns if c != column]
    hit = F.col(column).rlike(spec.pattern)
    groups = df.withColumns({f"_g{i}": F.when(hit, F.regexp_extract(column, spec.pattern, i + 1)) for i, _ in enumerate(spec.fields)})
    return groups.select(*rest, *[F.expr(f"try_cast(_g{i} AS {f.type})").alias(f.name) for i, f in enumerate(spec.fields)])


def split_loose(df: DataFrame, column: str, declared: list[str]) -> DataFrame:
    """Undeclared attributes of a JSON object as map _extra; null if it is no object."""
    whole = F.from_json(F.col(column), "map<string,string>")
    return df.withColumn("_extra", F.map_filter(whole, lambda k, v: ~k.isin(*declared)) if declared else whole)


def extract_json(df: DataFrame, spec: FeedSpec, column: str = "value") -> DataFrame:
    out = df.withColumns({f.name: F.expr(f"try_cast(get_json_object(`{column}`, '{f.path or '$.' + f.name}') AS {f.type})") for f in spec.fields})
    return split_loose(out, column, [f.name for f in spec.fields])


def summarise(blocks: DataFrame, columns: list[str], kind: str = "inverted", seq: str = "_seq") -> DataFrame:
    """What a chunk's indexer ships beside the data: inverted (column, key, seqs), minmax, hll or bloom, per block."""
    if kind == "inverted":
        from blocktrail.functions.keys import encode_column
        from blocktrail.operators.node import leaf_pairs

        return leaf_pairs(blocks, {c: encode_column(F.col(c), blocks.schema[c].dataType) for c in columns}, seq)
    if kind == "minmax":
        return blocks.groupBy(seq).agg(*[f(c).alias(f"{c}_{n}") for c in columns for n, f in (("min", F.min), ("max", F.max))])
    if kind == "hll":
        return blocks.groupBy(seq).agg(*[F.hll_sketch_agg(c).alias(f"{c}_hll") for c in columns])
    if kind == "bloom":
        from blocktrail.functions.bloom import node_blooms
        from blocktrail.functions.keys import encode_column

        pairs = None
        for c in columns:
            one = blocks.select(F.format_string("%s/%d", F.lit(c), seq).alias("node_id"), encode_column(F.col(c), blocks.schema[c].dataType).alias("key")).where("key is not null").distinct()
            pairs = one if pairs is None else pairs.unionByName(one)
        return node_blooms(pairs)
    raise ValueError(f"unknown indexer {kind}")
