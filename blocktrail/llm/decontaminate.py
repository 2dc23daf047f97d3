"""Benchmark decontamination: SimHash of item-sized windows, multi-index Hamming lookup, exact weighted similarity.

A window can reach the similarity only if it shares a shingle with an item, so fingerprints are taken of the windows
around shared shingles alone: an exact filter, of which the rest of the corpus costs one hash lookup per word. Their
fingerprints look up the items' by multi-index Hamming blocks (every item within the radius shares a block ball), and
candidates are compared by the weighted Jaccard similarity of their shingle counts.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blocktrail.llm.common import arrow_map, small_batches, utf8

WIDTH, SIMILARITY = 5, 0.8
#: Differing bits of 64 within which items are looked up: 3.5 standard deviations over the mean at similarity 0.8.
RADIUS, BLOCKS = 20, 8
#: Bytes that one broadcast index may take (see item_bytes); a larger benchmark is matched in several passes.
INDEX_BYTES = 64 << 20
_EDGES = b".,;:!?\"'()[]{}*#&%$|<>-_=+~`/\\"
_ODD = np.uint64(0x9E3779B97F4A7C15)


class _Codes(dict):
    """64-bit codes of words, kept while there are not too many; 0 for bare punctuation."""

    def __missing__(self, word: bytes) -> int:
        if len(self) >= 200_000:
            self.clear()
        core = word.strip(_EDGES)
        code = self[word] = (xxhash.xxh64_intdigest(core) or 1) if core else 0
        return code


def word_codes(text: bytes, codes: _Codes | None = None) -> np.ndarray:
    """64-bit codes of the words: ASCII lower case, without punctuation at their ends; bare punctuation is no word."""
    words = text.lower().split()
    found = np.fromiter(map((_Codes() if codes is None else codes).__getitem__, words), dtype=np.uint64, count=len(words))
    return found[found != 0]


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def shingle_codes(words: np.ndarray, width: int = WIDTH) -> np.ndarray:
    """A 64-bit code per run of that many words, repeats included; fewer words are one shingle, none give none."""
    if not len(words):
        return words
    width = min(width, len(words))
    n, out = len(words) - width + 1, np.zeros(len(words) - width + 1, dtype=np.uint64)
    for k in range(width):
        out = out * _ODD + words[k : k + n]
    return _mix(out + np.uint64(width))


def window_prints(codes: np.ndarray, starts: np.ndarray, size: int) -> np.ndarray:
    """SimHash of codes[s : s + size] for each start, by running bit counts."""
    bits = np.unpackbits(codes[:, None].view(np.uint8), axis=1).astype(np.int32)
    total = np.vstack([np.zeros((1, 64), dtype=np.int32), np.cumsum(bits, axis=0, dtype=np.int32)])
    return np.packbits(2 * (total[starts + size] - total[starts]) > size, axis=1)


def weighted_jaccard(a: Counter, b: Counter) -> float:
    both = sum(min(n, b[k]) for k, n in a.items() if k in b)
    return both / (sum(a.values()) + sum(b.values()) - both) if a or b else 0.0


def block_balls(radius: int, blocks: int = BLOCKS) -> list[int]:
    """How far each block must be searched so that every fingerprint within the radius is met in one of them."""
    each, extra = divmod(radius, blocks)
    return [each if b <= extra else each - 1 for b in range(blocks)]


@dataclass
class ItemIndex:
    """Items of one size (in shingles): fingerprints as 8 bytes, and per block and byte value the items within its ball, a
    bit each."""

    ids: list[int]
    counts: list[Counter]
    prints: np.ndarray
    tables: np.ndarray

    @classmethod
    def of(cls, ids: list[int], codes: list[np.ndarray], radius: int) -> ItemIndex:
        size = len(codes[0])
        prints = np.vstack([window_prints(c, np.array([0]), size) for c in codes])
        tables = np.zeros((BLOCKS, 256, len(ids)), dtype=bool)
        for b, reach in enumerate(block_balls(radius)):
            for n in range(max(0, reach) + 1):
                for flips in combinations(range(8), n):
                    mask = sum(1 << f for f in flips)
                    tables[b, prints[:, b] ^ mask, np.arange(len(ids))] = True
        return cls(ids, [Counter(c.tolist()) for c in codes], prints, np.packbits(tables, axis=2))

    def near(self, prints: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
        """(window, item) pairs within the radius."""
        met = self.tables[0, prints[:, 0]]
        for b in range(1, BLOCKS):
            met |= self.tables[b, prints[:, b]]
        w, i = np.nonzero(np.unpackbits(met, axis=1, count=len(self.ids)))
        ok = np.bitwise_count(prints[w] ^ self.prints[i]).sum(axis=1) <= radius
        return w[ok], i[ok]


@dataclass
class Benchmark:
    """The broadcast index of one pass: all shingle codes, and the items by their size in shingles and words."""

    known: np.ndarray
    sizes: dict[tuple[int, int], ItemIndex]
    similarity: float
    radius: int
    width: int

    @classmethod
    def of(cls, items: list[tuple[int, bytes]], width: int, similarity: float, radius: int) -> Benchmark:
        groups: dict[tuple[int, int], tuple[list[int], list[np.ndarray]]] = {}
        every = []
        for item, text in items:
            words = word_codes(text)
            if len(codes := shingle_codes(words, width)):
                ids, own = groups.setdefault((len(codes), min(width, len(words))), ([], []))
                ids.append(item)
                own.append(codes)
                every.append(codes)
        known = np.unique(np.concatenate(every)) if every else np.zeros(0, dtype=np.uint64)
        return cls(known, {k: ItemIndex.of(*v, radius) for k, v in groups.items()}, similarity, radius, width)

    def hits(self, text: bytes, known_words: _Codes | None = None) -> list[tuple[int, float, int, int]]:
        """(item, similarity, first word, words) of the best window per item; words as word_codes counts them."""
        words = word_codes(text, known_words)
        best: dict[int, tuple[float, int, int]] = {}
        shared: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        for (size, width), index in self.sizes.items():
            if width not in shared:
                codes = shingle_codes(words, width) if len(words) >= width else words[:0]
                at = np.searchsorted(self.known, codes)
                shared[width] = codes, np.nonzero(self.known[np.minimum(at, len(self.known) - 1)] == codes)[0]
            codes, hit = shared[width]
            last = len(codes) - size
            if not len(hit) or last < 0:
                # a text shorter than the item may still be most of it
                if not len(hit) or size * self.similarity > len(codes):
                    continue
                last, size = 0, len(codes)
            # windows around shared shingles, in stretches so that a very long text is never expanded whole
            first = np.maximum(hit - size + 1, 0)
            final = np.minimum(hit, last)
            ok = first <= final
            edges = np.stack([first[ok], final[ok]], axis=1)
            for a, b in _stretches(edges):
                local = codes[a : b + size]
                starts = np.arange(b - a + 1)
                w, i = index.near(window_prints(local, starts, size), self.radius)
                for x, y in zip(w.tolist(), i.tolist()):
                    s = weighted_jaccard(Counter(local[x : x + size].tolist()), index.counts[y])
                    item = index.ids[y]
                    if s >= self.similarity and s > best.get(item, (0.0, 0, 0))[0]:
                        best[item] = (s, a + x, size + width - 1)
        return [(item, *found) for item, found in sorted(best.items())]


def _stretches(edges: np.ndarray, most: int = 4096) -> Iterator[tuple[int, int]]:
    """Unions of overlapping [first, last] ranges sorted by first, cut to at most that many starts each."""
    at = end = None
    for a, b in edges.tolist():
        if at is not None and a <= end + 1:
            end = max(end, b)
        else:
            if at is not None:
                yield from ((x, min(end, x + most - 1)) for x in range(at, end + 1, most))
            at, end = a, b
    if at is not None:
        yield from ((x, min(end, x + most - 1)) for x in range(at, end + 1, most))


def item_bytes(text: bytes) -> int:
    """What an item takes in the broadcast index, at most: a word has two bytes of text and each shingle a code, a counted
    entry and its number; a table byte per block and byte value where it shares no byte with seven others; identifiers and
    objects."""
    return (len(text) // 2 + 1) * (8 + 24) + BLOCKS * 256 + 256


def _passes(benchmark: DataFrame, id_col: str, text_col: str, limit: int) -> Iterator[list[tuple[int, bytes]]]:
    """Items in runs whose index takes at most `limit` bytes (one item at least); the driver holds one run at a time."""
    run, held = [], 0
    for row in benchmark.select(F.col(id_col).cast("bigint").alias("i"), utf8(text_col).alias("t")).where("i is not null").toLocalIterator():
        size = item_bytes(row.t)
        if run and held + size > limit:
            yield run
            run, held = [], 0
        run.append((row.i, bytes(row.t)))
        held += size
    yield run


def contaminated(docs: DataFrame, benchmark: DataFrame, width: int = WIDTH, similarity: float = SIMILARITY, radius: int = RADIUS, index_bytes: int = INDEX_BYTES, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, item_id, similarity, first_word, words): each document with each benchmark item that one of its windows
    holds at that weighted Jaccard similarity or more, with the best window.

    A window has as many shingles as the item; of a text that is shorter the whole is taken. Of equally similar windows
    the first one is told. Null texts and items without
    words match nothing; repeated document rows give repeated rows; empty tables give none; extra columns are ignored.
    Documents are independent: no shuffle. The benchmark goes out in broadcasts of bounded size, one pass for each.
    """
    texts = docs.select(F.col(id_col).cast("bigint").alias("id"), utf8(text_col).alias("t"))
    out = None
    for run in _passes(benchmark, "item_id", "text", index_bytes):
        shared = docs.sparkSession.sparkContext.broadcast(Benchmark.of(run, width, similarity, radius))

        cache = _Codes()

        def rows(batch: pa.RecordBatch, shared=shared, cache=cache) -> dict:
            found = [(i, *h) for i, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()) for h in shared.value.hits(t, cache)]
            return {name: [f[k] for f in found] for k, name in enumerate(("doc_id", "item_id", "similarity", "first_word", "words"))}

        part = arrow_map(texts, rows, "doc_id bigint, item_id bigint, similarity double, first_word bigint, words bigint")
        out = part if out is None else out.unionByName(part)
    return out


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, width: int = WIDTH, similarity: float = SIMILARITY, radius: int = RADIUS, index_bytes: int = INDEX_BYTES, text_col: str = "text") -> DataFrame:
    """docs without the rows that hold a benchmark item; all columns, no shuffle."""
    at = docs.columns.index(text_col)
    for run in _passes(benchmark, "item_id", "text", index_bytes):
        shared = docs.sparkSession.sparkContext.broadcast(Benchmark.of(run, width, similarity, radius))

        def clean(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            cache = _Codes()
            for big in batches:
                for start in range(0, big.num_rows, 256):
                    batch = big.slice(start, 256)
                    texts = ((t if isinstance(t, bytes) else str(t if t is not None else "").encode("utf-8", "replace")) for t in batch.column(at).to_pylist())
                    yield batch.filter(pa.array([not shared.value.hits(t, cache) for t in texts], pa.bool_()))

        docs = small_batches(docs).mapInArrow(clean, docs.schema)
    return docs
