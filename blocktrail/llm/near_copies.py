"""Groups of near copies by word shingles, for stages that keep one document of each.

Candidates come from two indexes. SimHash fingerprints within two bits meet in the multi-index of simhash.py; but at a
Jaccard similarity of 0.8 fingerprints of 64 bits differ in six to ten bits, which no small ball reaches, so MinHash
bands add what SimHash must miss there. All candidates are verified by the exact Jaccard similarity of their shingles.

A band bucket of many texts is not compared pair by pair at once: its texts first meet two heads, and the texts of all
large buckets then go through an exact join over their rarest shingles, which leaves out only pairs that are in one
group already or cannot reach the similarity.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blocktrail.llm.common import arrow_map, materialise, utf8
from blocktrail.llm.components import components
from blocktrail.llm.simhash import fold, hashes, links, shingles

WIDTH, SIMILARITY = 5, 0.8
#: A pair of similarity 0.8 shares one of 20 bands of 8 with probability 0.975, of 0.85 with 0.998.
BANDS, DEPTH = 20, 8
#: Members of a bucket that are compared with one another; in larger ones with its centre and its first member, and then
#: by the join over rare shingles.
SMALL_BUCKET = 8
#: Texts of one shingle that one call compares; more are dealt into parts, and every two parts meet.
PART = 1024
#: Tasks over which the rows of one key meet what is known of it.
SALTS = 8
_MULTIPLY = np.uint64(0x9E3779B97F4A7C15)


def bands(codes: np.ndarray, count: int = BANDS, depth: int = DEPTH) -> np.ndarray:
    """One-permutation MinHash: the smallest code of each bin, empty bins filled from hashed other ones, hashed by band."""
    size = count * depth
    if not len(codes):
        return np.zeros(0, dtype=np.int64)
    codes = np.sort(codes)[::-1]
    least, full = np.zeros(size, dtype=np.uint64), np.zeros(size, dtype=bool)
    where = (codes % np.uint64(size)).astype(np.int64)
    least[where], full[where] = codes, True  # the last, smallest one stays
    filled, attempt = full.copy(), 0
    while not filled.all():
        attempt += 1
        empty = np.nonzero(~filled)[0]
        source = (empty * 2654435761 + attempt * 40503 * (empty + 7)) % size
        ok = full[source]
        least[empty[ok]] = least[source[ok]] + np.uint64(attempt)
        filled[empty[ok]] = True
        if attempt > 4 * size:
            least[~filled] = codes[-1]
            break
    out = np.zeros(count, dtype=np.uint64)
    for row in least.reshape(count, depth).T:
        out = (out ^ row) * _MULTIPLY
        out ^= out >> np.uint64(29)
    return (out ^ np.arange(count, dtype=np.uint64)).view(np.int64)


def _signatures(docs: DataFrame, width: int) -> DataFrame:
    def rows(batch: pa.RecordBatch) -> dict:
        content, prints, keys = [], [], []
        for text in batch.column(1).to_pylist():
            words = text.lower().split()
            digests = hashes(shingles(words, width))
            content.append(xxhash.xxh3_128_digest(b" ".join(words)))
            prints.append(fold(digests))
            keys.append(bands(np.unique(np.ascontiguousarray(digests).view(">u8").astype(np.uint64).ravel())).tolist() if len(digests) else [])
        return {"id": batch.column(0), "content": content, "fp": prints, "bands": keys}

    return arrow_map(docs.select("id", "t"), rows, "id bigint, content binary, fp bigint, bands array<bigint>")


def _bucket_pairs(keys: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(a, b) candidates of keys(id, key): within small buckets everybody, in larger ones everybody with the member that
    shares most buckets, the centre of its copies, and with the first. Also (id) of all members of larger ones."""
    sizes = keys.groupBy("key").agg(F.count("*").alias("n")).where("n > 1")
    salted = sizes.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    shared = materialise(keys.withColumn("salt", F.pmod(F.xxhash64("id"), F.lit(SALTS)).cast("int")).join(salted, ["key", "salt"]).select("id", "key", "n"), "buckets")
    popular = shared.groupBy("id").agg(F.sum("n").alias("met"))
    ranked = shared.where(f"n > {SMALL_BUCKET}").join(popular, "id")
    heads = ranked.groupBy("key").agg(F.max(F.struct("met", "id")).alias("top"), F.min("id").alias("first"))
    starred = shared.where(f"n > {SMALL_BUCKET}").join(heads.select("key", F.col("top.id").alias("centre"), "first"), "key")
    stars = starred.select("id", F.explode(F.array("centre", "first")).alias("other"))
    few = shared.where(f"n <= {SMALL_BUCKET}").groupBy("key").agg(F.collect_list("id").alias("ids"))  # at most SMALL_BUCKET
    every = few.select("ids", F.explode("ids").alias("id")).select("id", F.explode("ids").alias("other"))
    both = stars.unionByName(every).where("id <> other")
    return both.select(F.least("id", "other").alias("a"), F.greatest("id", "other").alias("b")).distinct(), shared.where(f"n > {SMALL_BUCKET}").select("id").distinct()


def _least_shared(size, similarity: float):
    """The smallest whole number of common shingles for that share of size; sums of floats err to the lower side."""
    return np.ceil(similarity * size - 1e-9).astype(np.int64)


def rare_pairs(texts: DataFrame, width: int, similarity: float) -> DataFrame:
    """(a, b), a < b: all pairs of texts(id, t, grp) of different groups that can have the similarity.

    Shingles are put in one order for all texts, rare ones first. Two sets that are similar enough share one of the first
    n - ceil(similarity * n) + 1 of each; at the first that they share, what follows in both must still be enough.
    """

    def coded(batch: pa.RecordBatch) -> dict:
        codes = [np.unique(hashes(shingles(t.lower().split(), width)).view(">u8").astype(np.uint64).ravel()).view(np.int64) for t in batch.column(1).to_pylist()]
        return {"id": batch.column(0), "grp": batch.column(2), "codes": pa.array(codes, pa.list_(pa.int64()))}

    coded_texts = materialise(arrow_map(texts.select("id", "t", "grp"), coded, "id bigint, grp bigint, codes array<bigint>", 64), "codes")
    single = coded_texts.select("id", "grp", F.explode("codes").alias("code"))
    spread = single.groupBy("code").agg(F.count("*").alias("held"), F.min("grp").alias("low"), F.max("grp").alias("high")).where("held > 1")
    # a shingle of one text comes first in the order, in any order, and meets nothing; so only the others are joined
    found = single.join(spread, "code").groupBy("id", "grp").agg(F.sort_array(F.collect_list(F.struct("held", "code", F.expr("low <> high").alias("parts")))).alias("common"))
    found = found.join(coded_texts.select("id", F.size("codes").alias("n")), "id")
    found = found.withColumn("alone", F.col("n") - F.size("common"))
    prefix = F.greatest(F.lit(0), F.col("n") - F.ceil(F.col("n") * similarity - 1e-9) + 1 - F.col("alone"))
    found = found.where(prefix > 0).withColumn("common", F.slice("common", F.lit(1), prefix.cast("int")))
    placed = found.select("id", "grp", "n", "alone", F.posexplode("common").alias("at", "s")).where("s.parts")
    placed = materialise(placed.select(F.col("s.code").alias("code"), "id", "grp", F.col("n").cast("bigint").alias("n"), (F.col("alone") + F.col("at")).cast("bigint").alias("at")), "rare")
    sizes = placed.groupBy("code").agg(F.count("*").alias("m"), F.min("grp").alias("low"), F.max("grp").alias("high")).where("low <> high")
    met = placed.join(sizes.select("code", F.ceil(F.col("m") / PART).cast("int").alias("parts")), "code")
    met = met.withColumn("part", F.pmod(F.xxhash64("id"), F.col("parts")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    # dealt by cell, not by code: the parts of one code that many texts hold go to as many tasks
    met = met.withColumn("i", F.least("part", "other")).withColumn("j", F.greatest("part", "other"))
    met = met.repartition(int(met.sparkSession.conf.get("spark.sql.shuffle.partitions")), "code", "i", "j")
    cells = met.groupBy("code", "i", "j").agg(F.collect_list(F.struct("id", "grp", "n", "at", F.col("part").cast("bigint").alias("part"))).alias("texts"))  # at most two parts

    def meet(batch: pa.RecordBatch) -> dict:
        held = batch.column(2)
        ends = np.cumsum([0, *(len(x) for x in held)])
        flat = held.flatten()
        ids, groups, n, at, part = (c.to_numpy(zero_copy_only=False) for c in flat.flatten())
        left, right = [], []
        for k, (i, j) in enumerate(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist())):
            own = np.arange(ends[k], ends[k + 1])
            x, y = (own, own) if i == j else (own[part[own] == i], own[part[own] == j])
            sizes = n[x][:, None] + n[y]
            ok = np.minimum((n - at)[x][:, None], (n - at)[y]) >= _least_shared(sizes, similarity / (1 + similarity))
            ok &= groups[x][:, None] != groups[y]
            if i == j:
                ok &= ids[x][:, None] < ids[y]
            p, q = np.nonzero(ok)
            left.append(ids[x[p]])
            right.append(ids[y[q]])
        a, b = (np.concatenate([*c, np.zeros(0, dtype=np.int64)]) for c in (left, right))
        return {"a": np.minimum(a, b), "b": np.maximum(a, b)}

    return arrow_map(cells.select("i", "j", "texts"), meet, "a bigint, b bigint", 64).distinct()


def _verified(pairs: DataFrame, bodies: DataFrame, width: int, similarity: float) -> DataFrame:
    """(u, v): the pairs(a, b) whose bodies(id, t), one by id, have the similarity."""
    sided = pairs.join(bodies.select(F.col("id").alias("a"), F.col("t").alias("s")), "a").join(bodies.select(F.col("id").alias("b"), "t"), "b").select("a", "b", "s", "t")

    def verify(batch: pa.RecordBatch) -> dict:
        ok, seen = [], {}

        def of(i: int, text: bytes) -> np.ndarray:
            if i not in seen:
                seen[i] = np.unique(hashes(shingles(text.lower().split(), width)).view(">u8").astype(np.uint64).ravel())
            return seen[i]

        for k in range(batch.num_rows):  # one pair's texts at a time are Python objects
            a, b, s, t = (c[k].as_py() for c in batch.columns)
            x, y = of(a, s), of(b, t)
            both = len(np.intersect1d(x, y, assume_unique=True))
            ok.append(both >= similarity * (len(x) + len(y) - both))
        return {"u": batch.column(0).filter(pa.array(ok, pa.bool_())), "v": batch.column(1).filter(pa.array(ok, pa.bool_()))}

    return arrow_map(sided, verify, "u bigint, v bigint", 64)


def _content(text: bytes) -> bytes:
    """What equal texts have in common: their words, A-Z lower-cased."""
    return xxhash.xxh3_128_digest(b" ".join(text.lower().split()))


def _bodies(texts: DataFrame, wanted: DataFrame) -> DataFrame:
    """(id, t): one text for each number of wanted(id, first, content), read where its first document is."""
    def rows(batch: pa.RecordBatch) -> dict:
        return {"first": batch.column(0), "content": [_content(t) for t in batch.column(1).to_pylist()], "t": batch.column(1)}

    near = texts.join(wanted.select(F.col("first").alias("id")).distinct(), "id", "left_semi")
    held = arrow_map(near.select("id", "t"), rows, "first bigint, content binary, t binary")
    return held.join(wanted, ["first", "content"]).dropDuplicates(["id"]).select("id", "t")


def _grouped(docs: DataFrame, id_col: str, text_col: str, width: int, similarity: float) -> DataFrame:
    """(id, content, leader, leading): for every distinct (id, content) of a group of copies the group's smallest id, and
    the content of the one text that stands for the group.

    The texts that are compared are the distinct contents, numbered in the order of (smallest id, content): rows that
    repeat an id with another text are texts of their own.
    """
    texts = docs.select(F.col(id_col).cast("bigint").alias("id"), utf8(text_col).alias("t")).where("id is not null")
    signed = materialise(_signatures(texts, width), "signatures")
    firsts = signed.groupBy("content").agg(F.min("id").alias("first"))
    order = ["first", "content"]
    numbered = materialise(firsts.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("number", F.monotonically_increasing_id()), "contents")
    # the join keys hold the id, so a large group of equal texts is no hot key
    alone = signed.withColumnRenamed("id", "first").join(numbered, order).dropDuplicates(order).where(F.size("bands") > 0)
    alone = materialise(alone.select(F.col("number").alias("id"), "first", "content", "fp", "bands"), "distinct")
    prints = alone.groupBy("fp").agg(F.min("id").alias("first"))
    near = links(prints.select("fp")).join(prints.select(F.col("fp").alias("u"), F.col("first").alias("a")), "u").join(prints.select(F.col("fp").alias("v"), F.col("first").alias("b")), "v")
    same = alone.select("id", "fp").join(prints, "fp").where("id <> first").select(F.col("first").alias("a"), F.col("id").alias("b"))
    banded, crowded = _bucket_pairs(alone.select("id", F.explode("bands").alias("key")))
    pairs = near.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).unionByName(same.select("a", "b")).unionByName(banded).distinct()
    pairs = materialise(pairs, "pairs")
    kept = pairs.select(F.col("a").alias("id")).unionByName(pairs.select(F.col("b").alias("id"))).distinct()
    bodies = materialise(_bodies(texts, alone.select("id", "first", "content").join(kept, "id", "left_semi")), "bodies")
    found = components(_verified(pairs, bodies, width, similarity))
    # every member of a large bucket has met its heads, so its text is among the bodies
    crowd = bodies.join(crowded, "id", "left_semi").join(found.select(F.col("node").alias("id"), "root"), "id", "left").select("id", "t", F.coalesce("root", "id").alias("grp"))
    rest = materialise(_verified(materialise(rare_pairs(crowd, width, similarity), "rare-pairs"), bodies, width, similarity), "rest")
    # the groups that the second pass joins
    ends = found.withColumnRenamed("node", "n")
    rest = rest.join(ends.select(F.col("n").alias("u"), F.col("root").alias("ru")), "u", "left").join(ends.select(F.col("n").alias("v"), F.col("root").alias("rv")), "v", "left")
    rest = components(rest.select(F.coalesce("ru", "u").alias("u"), F.coalesce("rv", "v").alias("v")))
    found = found.unionByName(rest.select("node", F.col("node").alias("root"))).groupBy("node").agg(F.min("root").alias("via"))
    found = found.join(rest.select(F.col("node").alias("via"), "root"), "via", "left").select(F.col("node").alias("number"), F.coalesce("root", "via").alias("root"))
    # the smallest number of a group has its smallest id
    led = numbered.join(found, "number", "left").select("first", "content", F.coalesce("root", "number").alias("number"))
    heads = numbered.select("number", F.col("first").alias("leader"), F.col("content").alias("leading"))
    groups = led.join(heads, "number").select("content", "first", "leader", "leading")
    # one content may be that of a third of all rows: they are spread over SALTS tasks
    salted = groups.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    placed = signed.select("id", "content").withColumn("salt", F.pmod(F.xxhash64("id"), F.lit(SALTS)).cast("int")).join(salted, ["content", "salt"])
    return placed.select("id", "content", "leader", "leading").distinct()


def near_copy_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, similarity: float = SIMILARITY) -> DataFrame:
    """(id, leader) of every document that has a copy: leader is the smallest id of its group.

    A group joins texts of equal words (A-Z lower-cased) and, over verified candidates, texts whose sets of word shingles
    have that Jaccard similarity or more; texts without words are copies of one another; null counts as empty; rows that
    repeat an id and its text count once, and with another text they are documents of their own, which may lie in other
    groups; a null id is in no group; an empty table gives no rows; extra columns are ignored.
    """
    placed = materialise(_grouped(docs, id_col, text_col, width, similarity), "groups")
    copies = placed.groupBy("leader", "leading").agg(F.count("*").alias("n")).where("n > 1").select("leader", "leading")
    return placed.join(copies, ["leader", "leading"], "left_semi").select("id", "leader").distinct()


def drop_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, similarity: float = SIMILARITY) -> DataFrame:
    """docs without the documents that follow another of their group, with all columns: of each group the row of the
    smallest id stays (of several texts under that id, the one whose hash is smallest), rows that repeat id and text once.
    Rows with a null id stay."""
    placed = _grouped(docs, id_col, text_col, width, similarity)
    gone = materialise(placed.where((F.col("id") != F.col("leader")) | (F.col("content") != F.col("leading"))).select("id", "content"), "copies")
    # rows of an id that has other texts or repetitions are told apart by their text
    many = materialise(docs.where(F.col(id_col).isNotNull()).groupBy(F.col(id_col).cast("bigint").alias("id")).agg(F.count("*").alias("n")).where("n > 1").select("id"), "repeated")
    plain = docs.join(gone.join(many, "id", "left_anti").select(F.col("id").alias(id_col)), id_col, "left_anti")
    plain = plain.join(many.withColumnRenamed("id", id_col), id_col, "left_anti").select(*[F.col(f"`{c}`") for c in docs.columns])
    if many.isEmpty():
        return plain
    told = docs.join(many.withColumnRenamed("id", id_col), id_col, "left_semi").select(*[F.col(f"`{c}`") for c in docs.columns])

    def rows(batch: pa.RecordBatch) -> dict:
        return {"id": batch.column(0), "raw": batch.column(1), "content": [_content(t) for t in batch.column(2).to_pylist()]}

    keyed = told.select(F.col(id_col).cast("bigint").alias("id"), F.xxhash64(utf8(text_col)).alias("raw"), utf8(text_col).alias("t"))
    keys = materialise(arrow_map(keyed, rows, "id bigint, raw bigint, content binary"), "repeated-keys")
    bare = keys.join(gone, ["id", "content"], "left_anti").groupBy("id", "content").agg(F.min("raw").alias("raw"))
    marked = told.withColumn("raw_hash_", F.xxhash64(utf8(text_col))).join(bare.select(F.col("id").alias("id_"), F.col("raw").alias("raw_")), (F.col(id_col) == F.col("id_")) & (F.col("raw_hash_") == F.col("raw_")), "left_semi")
    return plain.unionByName(marked.dropDuplicates([id_col, "raw_hash_"]).select(*[F.col(f"`{c}`") for c in docs.columns]))
