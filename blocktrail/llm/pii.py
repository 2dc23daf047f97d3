"""Personal data: exact base patterns, and a semi-Markov conditional random field that adds spans they miss.

The field labels tokens of a candidate region with segments: single tokens outside, or whole spans of up to MAX_TOKENS
tokens of one kind. Features look at a whole candidate span (its shape, digits, groups, check sum, neighbours, words before
it), so a dynamic program over (end, length, kind) chooses boundaries and kinds together. What a base pattern found is a
segment that every path must take, so no other span can cut it. The field is trained here by conditional likelihood on
generated sentences, with a fixed seed.
"""

from __future__ import annotations

import hashlib
import random
import re
from functools import lru_cache
from math import exp, log

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blocktrail.llm.common import arrow_map, utf8

KINDS = ("email", "ip", "card", "phone")
MAX_TOKENS = 24
#: An added span must be this likely against the same region without it.
LEAST_ODDS = 2.0

_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DIGIT = re.compile(r"[0-9]")
# Possessive: a shorter part is always followed by a digit, so giving back never helps.
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        x = int(d) * (1 + i % 2)
        total += x - 9 if x > 9 else x
    return total % 10 == 0


def _emails(text: str) -> list[tuple[int, int]]:
    """Leftmost matches, by way of the @ signs: everything before an @ that can belong to it starts the match."""
    found, free, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > free and text[start - 1] in _LOCAL:
            start -= 1
        end = at + 1
        if start < at and (m := _DOMAIN.match(text, at + 1)):
            found.append((start, m.end()))
            free = end = m.end()
        at = text.find("@", end)
    return found


def base_spans(text: str) -> dict[str, list[tuple[int, int]]]:
    out: dict[str, list[tuple[int, int]]] = {k: [] for k in KINDS}
    if "@" in text:
        out["email"] = _emails(text)
    if _DIGIT.search(text):
        out["ip"] = [m.span() for m in _IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p) <= 255 for p in m[0].split("."))]
        for m in _CARD.finditer(text):
            digits = m[0].replace(" ", "").replace("-", "")
            if 16 <= len(digits) <= 19 and luhn(digits):
                out["card"].append(m.span())
        if "+" in text:
            out["phone"] = [m.span() for m in _PHONE.finditer(text) if 8 <= sum(c.isdigit() for c in m[0]) <= 15]
    return out


# --- regions and tokens -----------------------------------------------------------------------------------------------

_TOKEN = re.compile(r"[A-Za-z]+|[0-9]+|\s+|.", re.S)
#: What can hold something that the base patterns miss: runs of digits and what groups them, and addresses spelt out,
#: which are found by their "at" and taken from there to both sides.
_NUMBERS = re.compile(r"[0-9(][0-9().\x20/-]*+")
_AT = re.compile(r"\x20?[\[({]\x20?(?:at|AT)\x20?[\])}]\x20?|\x20(?:at|AT)\x20(?=[A-Za-z0-9-]++\x20(?:dot|DOT)\x20)")
_HOST = re.compile(r"[A-Za-z0-9-]++(?:(?:\x20?[\[({]\x20?(?:dot|DOT)\x20?[\])}]\x20?|\x20(?:dot|DOT)\x20|\.)[A-Za-z0-9-]++)+")
_SPELT = re.compile(r"[A-Za-z0-9._%+-]+(?:\x20?[\[({]\x20?(?:at|AT)\x20?[\])}]\x20?|\x20(?:at|AT)\x20)[A-Za-z0-9-]+(?:(?:\x20?[\[({]\x20?(?:dot|DOT)\x20?[\])}]\x20?|\x20(?:dot|DOT)\x20|\.)[A-Za-z0-9-]+)+")
_NUMERIC = re.compile(r"[0-9(][0-9() ./-]*[0-9]")
# Words that speak for a kind, and words that speak for a number of another sort.
_CUES = {"email": {"mail", "email", "contact", "write", "an", "reach"}, "ip": {"ip", "host", "server", "address"}, "card": {"card", "visa", "credit", "amex", "mastercard", "karte", "carte"}, "phone": {"tel", "phone", "call", "fax", "mobile", "dial", "telefon", "tlf", "ring", "cell", "appelez", "llamar"}}
_OTHER = {"order", "invoice", "ref", "reference", "no", "nr", "id", "isbn", "serial", "part", "sku", "version", "ticket", "case", "tracking", "item", "model", "page", "pages", "vol", "section", "lot", "batch"}


def _regions(text: str, base: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Stretches of text to decide on, in order and apart from one another."""
    found = []
    for m in _NUMBERS.finditer(text):
        end = m.end()
        while end > m.start() and not text[end - 1].isdigit():
            end -= 1
        if sum(c.isdigit() for c in text[m.start() : end]) >= 7:
            found.append((m.start(), end))
    for m in _AT.finditer(text):
        start = m.start()
        while start > 0 and text[start - 1] in _LOCAL:
            start -= 1
        if start < m.start() and (host := _HOST.match(text, m.end())):
            found.append((start, host.end()))
    out: list[list[int]] = []
    for a, b in sorted(found):
        for x, y in base:  # a base span belongs to a region as a whole
            if x < b and a < y:
                a, b = min(a, x), max(b, y)
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


def shape(span: str) -> str:
    """Letters as w, digit runs with their lengths, everything else as it is."""
    return re.sub(r"[0-9]+", lambda m: f"d{min(len(m[0]), 9)}", re.sub(r"[A-Za-z]+", "w", span.replace("at", "@").replace("dot", ".")))


def span_features(text: str, tokens: list[tuple[int, int]], i: int, j: int, kind: str) -> list[str]:
    start, end = tokens[i][0], tokens[j - 1][1]
    span = text[start:end]
    digits = "".join(c for c in span if c.isdigit())
    groups = re.findall(r"[0-9]+", span)
    before, after = text[start - 1 : start], text[end : end + 2]
    near = re.findall(r"[a-z]+", text[max(0, start - 24) : start].lower())[-3:]
    cue, other = bool(_CUES[kind] & set(near)), bool(_OTHER & set(near))
    joined = after[:1].isalnum() or (after[:1] in "@-/%." and after[1:].isalnum())
    out = [
        "bias",
        f"digits{min(len(digits), 20)}",
        f"groups{min(len(groups), 6)}",
        f"luhn{len(digits) >= 13 and luhn(digits)}{min(len(digits), 20)}",
        f"at{'@' in span or bool(re.search('[({[] ?at ?[])}]', span, re.I))}",
        f"letters{any(c.isalpha() for c in span)}",
        f"quad{len(groups) == 4 and all(int(g) <= 255 for g in groups) and span.count('.') == 3}",
        f"edge{before.isalnum() or before in '@.-/+$'}{joined}" if before else f"edge^{joined}",
        f"cue{cue}{other}",
        f"first{span[0] if not span[0].isalnum() else 'a' if span[0].isalpha() else '0'}",
        f"zeros{len(span) - len(span.lstrip('0(')) if not any(c.isalpha() for c in span) else '-'}cue{cue}",
        f"last{span[-1] if not span[-1].isalnum() else 'a' if span[-1].isalpha() else '0'}",
        f"separated{len(set(re.sub('[A-Za-z0-9]', '', span)))}",
        f"grouped{len(groups) > 1}cue{cue}other{other}",
    ]
    if not any(c.isalpha() for c in span):
        out.append("shape" + shape(span))
        out.append(f"shape{shape(span)}cue{cue}")
    return [f"{kind}|{f}" for f in out]


def _possible(text: str, tokens: list[tuple[int, int]], i: int, j: int) -> list[str]:
    """Kinds a span may have at all: the hard part of the field."""
    first, last = text[tokens[i][0]], text[tokens[j - 1][1] - 1]
    if not last.isalnum() or not (first.isalnum() or first == "("):
        return []
    span = text[tokens[i][0] : tokens[j - 1][1]]
    if any(c.isalpha() for c in span):
        return ["email"] if _SPELT.fullmatch(span) else []
    if not _NUMERIC.fullmatch(span) or span.count("(") != span.count(")"):
        return []
    n, kinds = sum(c.isdigit() for c in span), []
    if 13 <= n <= 19:
        kinds.append("card")
    if 7 <= n <= 15:
        kinds.append("phone")
    if span.count(".") == 3 and 4 <= n <= 12:
        kinds.append("ip")
    return kinds


Spans = dict[int, list[tuple[int, str, list[str]]]]


def lattice(text: str, base: list[tuple[int, int]] = (), inside: tuple[int, int] | None = None) -> tuple[list[tuple[int, int]], Spans, dict[int, int]]:
    """Tokens of text (or of one stretch of it), for each end the spans (start, kind, features) that can end there, and
    the base spans as (end token: start token), which every path takes and no other span touches."""
    low, high = inside or (0, len(text))
    cuts = {x for span in base for x in span}
    tokens = []
    for m in _TOKEN.finditer(text, low, high):
        a = m.start()
        for c in sorted(x for x in cuts if m.start() < x < m.end()) if cuts else ():
            tokens.append((a, c))
            a = c
        tokens.append((a, m.end()))
    at = {a: k for k, (a, _) in enumerate(tokens)}
    until = {b: k + 1 for k, (_, b) in enumerate(tokens)}
    forced = {until[b]: at[a] for a, b in base if a in at and b in until}
    taken = bytearray(len(tokens))
    for j, i in forced.items():
        taken[i:j] = b"\1" * (j - i)
    ends: Spans = {}
    for j in range(1, len(tokens) + 1):
        for i in range(j - 1, max(0, j - MAX_TOKENS) - 1, -1):
            if taken[i]:
                break
            for kind in _possible(text, tokens, i, j):
                ends.setdefault(j, []).append((i, kind, span_features(text, tokens, i, j, kind)))
    return tokens, ends, forced


def _score(weights: dict[str, float], features: list[str]) -> float:
    return sum(weights.get(f, 0.0) for f in features)


def _plus(a: float, b: float) -> float:
    return b if a == float("-inf") else a if b == float("-inf") else max(a, b) + log(1 + exp(-abs(a - b)))


def train(sentences: list[tuple[str, list[tuple[str, int, int]]]], rounds: int = 12, rate: float = 0.25, decay: float = 0.002) -> dict[str, float]:
    """Stochastic gradient ascent on the conditional likelihood, by forward and backward sums over segmentations."""
    weights: dict[str, float] = {}
    built = []
    for text, gold in sentences:
        tokens, ends, _ = lattice(text)
        if ends:
            want = set(gold)
            built.append((len(tokens), ends, {(i, j, k) for j, spans in ends.items() for i, k, _ in spans if (k, tokens[i][0], tokens[j - 1][1]) in want}))
    for r in range(rounds):
        step = rate / (1 + 0.3 * r)
        for n, ends, gold in built:
            scores = {(i, j, k): _score(weights, f) for j, spans in ends.items() for i, k, f in spans}
            alpha, beta = [0.0] + [float("-inf")] * n, [float("-inf")] * n + [0.0]
            for j in range(1, n + 1):
                alpha[j] = alpha[j - 1]
                for i, k, _ in ends.get(j, ()):
                    alpha[j] = _plus(alpha[j], alpha[i] + scores[i, j, k])
            for j in range(n, 0, -1):
                beta[j - 1] = _plus(beta[j - 1], beta[j])
                for i, k, _ in ends.get(j, ()):
                    beta[i] = _plus(beta[i], scores[i, j, k] + beta[j])
            for j, spans in ends.items():
                for i, k, f in spans:
                    pull = ((i, j, k) in gold) - exp(min(0.0, alpha[i] + scores[i, j, k] + beta[j] - alpha[n]))
                    if abs(pull) > 1e-4:
                        for name in f:
                            weights[name] = weights.get(name, 0.0) * (1 - decay * step) + step * pull
    return weights


def sentences(count: int = 900, seed: int = 5) -> list[tuple[str, list[tuple[str, int, int]]]]:
    """Generated training text: personal data in forms the base patterns miss, among numbers that are none."""
    rng = random.Random(seed)
    d = lambda n: "".join(rng.choice("0123456789") for _ in range(n))
    word = lambda: "".join(rng.choice("abcdefghilmnoprstu") for _ in range(rng.randint(2, 9)))
    cue = lambda kind: rng.choice(sorted(_CUES[kind])) + rng.choice([" ", ": ", " us ", " me at "])

    def card(n: int) -> str:
        digits = rng.choice("3456") + d(n - 2)
        return digits + next(c for c in "0123456789" if luhn(digits + c))

    def grouped(s: str, sizes: tuple[int, ...], by: str) -> str:
        out, at = [], 0
        for n in sizes:
            out.append(s[at : at + n])
            at += n
        return by.join(out)

    def one() -> tuple[str | None, str, str]:
        """(kind or None, words before it, text)."""
        pick = rng.randrange(22)
        if pick < 3:
            by = rng.choice("- .")
            return "phone", "", rng.choice([f"({d(3)}) {d(3)}-{d(4)}", f"({d(3)}) {d(3)} {d(4)}", f"{d(3)}{by}{d(3)}{by}{d(4)}", f"({d(3)}){d(3)}-{d(4)}"])
        if pick < 6:  # national and international forms that need a word to be told from other numbers
            by, area = rng.choice(" -/."), "0" + d(rng.randint(1, 4))
            return "phone", cue("phone"), rng.choice([f"{area}{by}{d(rng.randint(5, 8))}", f"{area} {d(3)} {d(rng.randint(2, 4))}", f"({area}) {d(rng.randint(5, 8))}", f"0{d(1)} {d(2)} {d(2)} {d(2)} {d(2)}", f"00{d(2)} {d(2)} {d(4)} {d(4)}", f"00{d(2)} {d(3)} {d(6)}", f"{d(3)}-{d(4)}", d(rng.randint(9, 11))])
        if pick < 8:
            return "card", rng.choice(["", cue("card")]), rng.choice([grouped(card(15), (4, 6, 5), rng.choice(" -")), card(15), card(13)])
        if pick < 10:
            a, o, c, z = rng.choice([("[", "]", "[", "]"), ("(", ")", "(", ")"), ("{", "}", "{", "}")])
            s = rng.choice(["", " "])
            host = rng.choice([word(), f"{word()}-{word()}"])
            return "email", rng.choice(["", cue("email")]), rng.choice([f"{word()}{s}{a}at{o}{s}{host}{s}{c}dot{z}{s}{rng.choice(['com', 'org', 'net'])}", f"{word()} at {host} dot {rng.choice(['com', 'org', 'de'])}", f"{word()}.{word()}{s}{a}at{o}{s}{host}.{rng.choice(['com', 'org'])}"])
        wrong = card(16)
        wrong = wrong[:-1] + str((int(wrong[-1]) + rng.randint(1, 9)) % 10)
        if pick < 14:  # the same shapes under other words, and longer codes that begin like a number to call
            other = rng.choice(sorted(_OTHER)) + rng.choice([" ", ": ", " ", ". "])
            return None, other, rng.choice([f"{d(3)}-{d(3)}-{d(4)}", f"{d(3)}-{d(3)}-{d(4)}-{d(2)}", f"0{d(2)} {d(7)}", f"{d(3)}-{d(4)}", d(rng.randint(8, 12)), f"{d(4)} {d(4)} {d(4)}", card(15), f"00{d(8)}", f"{d(3)}.{d(3)}.{d(4)}"])
        return None, "", rng.choice([d(rng.randint(9, 22)), wrong, f"{d(4)}-{d(2)}-{d(2)}", f"{d(2)}/{d(2)}/{d(4)}", f"{d(4)}-{d(4)}", f"{d(3)} {d(3)} {d(3)}", f"{d(1)}.{d(2)}.{d(4)}", f"{d(5)} {d(5)}", grouped(wrong, (4, 4, 4, 4), " "), f"{d(2)}:{d(2)} {d(6)}", f"{d(4)} {d(4)} {d(4)}", f"{d(2)}.{d(3)}.{d(3)}.{d(3)}", f"{d(4)}.{d(4)} {d(4)}", f"978-{d(1)}-{d(4)}-{d(4)}-{d(1)}", f"{d(3)}-{d(3)}-{d(4)}-{d(2)}", f"{d(3)}-{d(3)}-{d(4)}/{d(1)}", f"0{d(2)} {d(7)}", f"00{d(2)} {d(3)} {d(6)}", " ".join(d(rng.randint(1, 3)) for _ in range(rng.randint(4, 12))), f"{d(4)} {d(2)} {d(2)} {d(4)}"])

    made = []
    for _ in range(count):
        text, gold = word() + " ", []
        for _ in range(rng.randint(1, 2)):
            text += " ".join(word() for _ in range(rng.randint(0, 2))) + " "
            kind, before, value = one()
            text += before
            if kind:
                gold.append((kind, len(text), len(text) + len(value)))
            text += value + rng.choice([" ", ". ", ", "]) + word() + " "
        made.append((text, gold))
    return made


@lru_cache(maxsize=1)
def model() -> tuple[tuple[str, float], ...]:
    return tuple(sorted(train(sentences()).items()))


def best_path(n: int, ends: Spans, forced: dict[int, int], weights: dict[str, float]) -> list[tuple[int, int, str, float]]:
    """The segmentation of the highest score, as its spans (first token, end token, kind, score) beside the forced ones;
    of equal scores the one with fewer spans."""
    low = float("-inf")
    inner = bytearray(n + 1)
    for j, i in forced.items():
        inner[i + 1 : j] = b"\1" * max(0, j - i - 1)
    best: list[tuple[float, tuple[int, int, str, float] | None, int]] = [(0.0, None, 0)]
    for j in range(1, n + 1):
        if inner[j]:
            best.append((low, None, j - 1))
        elif j in forced:
            best.append((best[forced[j]][0], None, forced[j]))
        else:
            top = (best[j - 1][0], None, j - 1)
            for i, kind, f in ends.get(j, ()):
                s = _score(weights, f)
                if best[i][0] + s > top[0]:
                    top = (best[i][0] + s, (i, j, kind, s), i)
            best.append(top)
    out, j = [], n
    while j > 0:
        _, step, back = best[j]
        if step is not None:
            out.append(step)
        j = back
    return out[::-1]


def added_spans(text: str, weights: dict[str, float], base: dict[str, list[tuple[int, int]]]) -> list[tuple[str, int, int]]:
    """Best segmentation of every candidate region, in which base spans (those that overlap others aside) are fixed."""
    fixed: list[tuple[int, int]] = []
    for span in sorted(s for spans in base.values() for s in spans):
        if not fixed or span[0] >= fixed[-1][1]:
            fixed.append(span)
    taken = sorted(s for spans in base.values() for s in spans)
    out = []
    for a, b in _regions(text, fixed):
        tokens, ends, forced = lattice(text, [s for s in fixed if a <= s[0] and s[1] <= b], (a, b))
        if not ends:
            continue
        for i, j, kind, s in best_path(len(tokens), ends, forced, weights):
            span = (tokens[i][0], tokens[j - 1][1])
            if s >= LEAST_ODDS and not any(x < span[1] and span[0] < y for x, y in taken):
                out.append((kind, *span))
    return out


def listed(spans: dict[str, list[tuple[int, int]]]) -> str:
    return ",".join(f"{k}:{s}:{e}" for k in KINDS for s, e in sorted(spans[k]))


def find_private(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", weights: dict[str, float] | None = None) -> DataFrame:
    """(id, n_email, n_ip, n_card, n_phone, base_sha256, spans) of every whole text.

    The counts and the hash are of the base patterns; spans lists these and the ones the field adds, by kind and start,
    in code points. Null texts count as empty; repeated rows give repeated rows; an empty table gives none; extra columns
    are ignored. Texts are independent: no shuffle.
    """
    weights = dict(model()) if weights is None else weights

    def rows(batch: pa.RecordBatch) -> dict:
        made: dict[str, list] = {name: [] for name in ("n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans")}
        for raw in batch.column(1).to_pylist():
            text = raw.decode("utf-8", "replace")
            base = base_spans(text)
            for k in KINDS:
                made[f"n_{k}"].append(len(base[k]))
            told = listed(base)
            made["base_sha256"].append(hashlib.sha256(told.encode()).hexdigest())
            if more := added_spans(text, weights, base):
                every = {k: base[k] + [(s, e) for kind, s, e in more if kind == k] for k in KINDS}
                told = listed(every)
            made["spans"].append(told)
        return {"id": batch.column(0), **made}

    schema = "id bigint, n_email bigint, n_ip bigint, n_card bigint, n_phone bigint, base_sha256 string, spans string"
    return arrow_map(docs.select(F.col(id_col).cast("bigint").alias("id"), utf8(text_col).alias("t")), rows, schema)
