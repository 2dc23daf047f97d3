"""SimHash, near copies, HTML, quality, personal data, decontamination, licenses, the pipeline: against brute force."""

import hashlib
import random
import re
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from blocktrail.llm import decontaminate, html_text, knn_quality, licenses, near_copies, pii, quality_rules, simhash
from blocktrail.llm.common import table
from blocktrail.llm.components import components
from blocktrail.llm.queries import op1_simhash
from blocktrail.llm.textfeatures import counts, repeated_words
from tests.conftest import SMALL
from tests.llm.test_native import AWKWARD, docs

rng = random.Random(8)
VOCABULARY = ["".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 7))) for _ in range(800)]


def prose(n, r=rng):
    return " ".join(r.choice(VOCABULARY) for _ in range(n))


def edited(text, n, r=rng):
    words = text.split()
    for _ in range(n):
        words[r.randrange(len(words))] = r.choice(VOCABULARY)
    return " ".join(words)


# --- op 1


def fingerprint(text, width=3):
    words = [w for w in re.split(r"[\x20\x09-\x0d]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text)) if w]
    found = [" ".join(words[i : i + width]) for i in range(len(words) - width + 1)] if len(words) >= width else [" ".join(words)] * bool(words)
    hashed = [xxhash.xxh64_intdigest(s.encode(), 42) for s in found]
    return sum((2 * sum(h >> b & 1 for h in hashed) > len(hashed)) << b for b in range(64))


def brute_components(prints):
    parent = {i: i for i, _ in prints}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, a in prints:
        for j, b in prints:
            if i < j and (a ^ b).bit_count() <= 2:
                parent[max(root(i), root(j))] = min(root(i), root(j))
    return {i: root(i) for i, _ in prints}


def test_simhash_against_brute_force(spark):
    got = {r.doc_id: r for r in op1_simhash(spark, SMALL).collect()}
    text = {r.doc_id: r.text for r in table(spark, SMALL, "documents").collect()}
    prints = {i: fingerprint(t) for i, t in text.items()}
    assert {i: r.fingerprint for i, r in got.items()} == {i: f"{p:016x}" for i, p in prints.items()}
    assert {i: r.component_id for i, r in got.items()} == brute_components(list(prints.items()))


def test_simhash_links_in_dense_clouds(spark):
    """Chains and clouds of close fingerprints: every link counts, also the indirect ones."""
    r = random.Random(1)
    prints = set()
    for _ in range(6):
        p = r.getrandbits(64)
        for _ in range(40):
            prints.add(p)
            for _ in range(r.choice([1, 1, 2, 3])):
                p ^= 1 << r.randrange(64)
    prints = list(enumerate(sorted(prints)))
    signed = spark.createDataFrame([(p - (1 << 64) if p >> 63 else p,) for _, p in prints], "fp bigint")
    found = {r.node: r.root for r in components(simhash.links(signed, 2)).collect()}
    groups = defaultdict(set)
    for i, p in prints:
        s = p - (1 << 64) if p >> 63 else p
        groups[found.get(s, s)].add(i)
    brute = defaultdict(set)
    for i, root in brute_components(prints).items():
        brute[root].add(i)
    assert sorted(map(sorted, groups.values())) == sorted(map(sorted, brute.values()))
    with pytest.raises(ValueError):
        simhash.links(signed, 3)
    assert len(set(simhash.ball(1, 32))) == 33 and len(set(simhash.ball(2, 32))) == 1 + 32 + 32 * 31 // 2


def test_simhash_edge_rows(spark):
    rows = docs(spark, AWKWARD)
    got = [(r.id, r.fp, r.component) for r in simhash.simhash_components(rows).collect()]
    assert len(got) == len(AWKWARD)
    assert {(i, c) for i, fp, c in got if fp == 0} == {(1, 1), (2, 1)}  # null and empty
    assert [c for i, _, c in got if i == 4] == [4, 4]
    assert simhash.simhash_components(docs(spark, [])).count() == 0


def test_components_of_paths_and_stars(spark):
    edges = [(i, i + 1) for i in range(60)] + [(100, 200 + i) for i in range(50)] + [(7, 7), (300, 301), (301, 300)]
    got = {r.node: r.root for r in components(spark.createDataFrame(edges, "u bigint, v bigint")).collect()}
    assert {got[i] for i in range(61)} == {0} and {got[200 + i] for i in range(50)} == {100} and got[301] == 300


# --- near copies


def test_near_copies(spark):
    base = [prose(200) for _ in range(6)]
    rows = [(i, b, "s") for i, b in enumerate(base)]
    rows += [(100 + i, edited(base[i % 6], 2), "s") for i in range(60)]
    rows += [(300, base[0].upper(), "s"), (301, "  " + base[1] + "\n", "s"), (400, prose(200), "s"), (401, None, "s"), (402, "", "s"), (403, "one two", "s"), (300, base[0].upper(), "s")]
    got = {r.id: r.leader for r in near_copies.near_copy_groups(docs(spark, rows)).collect()}
    sets = {i: {tuple((t or "").lower().split()[k : k + 5]) for k in range(max(1, len((t or "").split()) - 4))} for i, t, _ in rows}
    for i in range(60):
        a, b = sets[100 + i], sets[i % 6]
        if len(a & b) / len(a | b) >= 0.8:
            assert got[100 + i] == i % 6
    assert got[300] == 0 and got[301] == 1 and 400 not in got and 403 not in got
    assert got[402] == 401  # texts without words are copies of one another
    kept = [r.doc_id for r in near_copies.drop_copies(docs(spark, rows)).collect()]
    assert len(kept) == len(set(kept)) and {0, 1, 2, 3, 4, 5, 400, 401, 403} <= set(kept) and not {300, 301, 402} & set(kept)
    assert near_copies.drop_copies(docs(spark, [])).count() == 0
    assert near_copies.drop_copies(docs(spark, AWKWARD)).where("doc_id is null").count() == 1


# --- op 2

PAGE = """<!DOCTYPE html><html><head><title>T &amp</title><style>p{}</style><script>var x="</p><article>";</script></head><body>
<header><a href=/>Home</a></header><nav class="main"><ul><li><a href="/a">Long menu entry with many words in it</a></li></ul></nav>
<div class="cookie-notice"><p>We use cookies, please accept all of them now, thank you very much indeed.</p></div>
<!-- <p>hidden</p> --><div class='ad'>Buy <b>this</b></div>
<article><h1>Head &quot;line&quot;</h1><p>First&nbsp;para with <b>bo</b>ld
 text.<br>More.<p>Tiny<p>1 &lt; 2 &#8364; &am <aside>Side</aside><form><input value=">"><button>Go</button></form>
<ul><li>Item one</li><li>Item two</li></ul><div class="advert sponsor">Ad inside</div></article>
<div id="comments"><article class="c"><p>A reader comment that is quite long, longer than the article text itself.</p></article></div>
<footer>&copy; x</footer></body></html>"""


def test_main_text():
    assert html_text.main_text(PAGE) == 'Head "line"\nFirst para with bold text. More.\nTiny\n1 < 2 € &am\nItem one\nItem two'
    assert html_text.main_text("") == "" and html_text.main_text("<p></p>") == ""
    assert html_text.main_text("<article><p>x</article>") == "x"
    assert html_text.main_text("<article>open <div class=ad>never closed<p>next") == "open\nnext"
    plain = "<div class=menu><a href=1>One</a></div><div><p>" + "word " * 40 + "</p><p>end</p></div><div class=x><a href=2>other page</a></div>"
    assert html_text.main_text(plain) == ("word " * 40).strip() + "\nend"
    html_text.main_text("<a href='" * 3000)  # broken markup stays linear
    html_text.main_text("<div class=ad>" * 5000 + "x")


def test_extract_rows(spark):
    rows = spark.createDataFrame([(1, "u", PAGE, "x"), (2, None, None, "x"), (1, "u", PAGE, "x")], "page_id bigint, url string, html string, text string")
    got = html_text.extract(rows).collect()
    assert len(got) == 3 and got[1].text == "" and got[0].n_chars == len(got[0].text)
    assert html_text.extract(rows.limit(0)).count() == 0


def test_given_pages(spark):
    import html

    for r in table(spark, SMALL, "pages").collect():
        article = re.search(r"<article>(.*?)</article>", r.html, re.S)[1]
        blocks = [" ".join(html.unescape(re.sub(r"<[^>]*>", "", b)).split()) for b in re.split(r"</?(?:p|h1)>", article)]
        assert html_text.main_text(r.html) == "\n".join(b for b in blocks if b)


# --- op 10 and op 5


def slow_counts(text):
    words = [w for w in re.split(r"[\x20\x09-\x0d]+", text) if w]
    windows = Counter(tuple(words[i : i + 3]) for i in range(len(words) - 2))
    covered = {k for i in range(len(words) - 2) if windows[tuple(words[i : i + 3])] > 1 for k in range(i, i + 3)}
    seen, again = set(), 0
    for line in text.split("\n"):
        if re.search(r"[^\x20\x09-\x0d]", line):
            again += line in seen
            seen.add(line)
    return {"n_words": len(words), "word_chars": sum(map(len, words)), "n_symbols": sum(c in "#*$%&|<>" for c in text), "n_dup_lines": again, "n_repeat_words": len(covered)}


def test_base_counts(spark):
    texts = [r.text for r in table(spark, SMALL, "documents").collect()] + ["", "a", "a b c a b c", "x\n\nx\n \nx", "é ü # a", "a " * 50]
    for t in texts:
        assert counts(t.encode())[0] == slow_counts(t)
    ids = np.array([0, 1, 2, 0, 1, 2, 5], dtype=np.int64)
    assert repeated_words(ids, 6) == repeated_words(ids, 1 << 31) == 6


def test_quality_rules(spark):
    rows, labels = table(spark, SMALL, "documents"), table(spark, SMALL, "labels")
    got = quality_rules.score_rules(rows, quality_rules.train(rows, labels))
    told = got.join(labels, got.id == labels.doc_id).where("not base_failed").toPandas()
    assert (told.kept == (told.quality == 1)).mean() > 0.9
    assert got.where("base_failed and kept").count() == 0 and got.count() == rows.count()
    blank = quality_rules.train(rows, labels.limit(0))
    assert quality_rules.score_rules(docs(spark, AWKWARD), blank).where("kept").count() == 0
    assert quality_rules.score_rules(docs(spark, []), blank).count() == 0
    kept = quality_rules.keep_good(rows, quality_rules.train(rows, labels))
    assert {r.doc_id for r in kept.collect()} == {r.id for r in got.where("kept").collect()} and kept.columns == rows.columns


def test_held_out_quality(spark):
    import zlib

    sf = "/root/testdata/sf0.01"
    labels = table(spark, sf, "labels")
    got = knn_quality.score_quality(table(spark, sf, "documents"), labels)
    told = got.join(labels, got.id == labels.doc_id).toPandas()
    assert all(h == (zlib.crc32(str(i).encode()) % 4 == 2) for i, h in zip(told.id, told.held_out))
    test = told[told.held_out]
    assert (test.predicted == test.quality).mean() >= 0.95 and test.score.between(0, 1).all()
    flipped = labels.withColumn("quality", F.when(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2, 1 - F.col("quality")).otherwise(F.col("quality")))
    again = knn_quality.score_quality(table(spark, sf, "documents"), flipped).toPandas().set_index("id").score
    assert np.allclose(again.loc[told.id].to_numpy(), told.score.to_numpy())  # held-out labels teach nothing
    assert knn_quality.score_quality(docs(spark, AWKWARD), labels.limit(0)).where("score <> 0.5").count() == 0
    assert knn_quality.score_quality(docs(spark, []), labels).count() == 0


# --- op 6

EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def slow_base(text):
    digits = lambda s: "".join(c for c in s if c in "0123456789")
    return {
        "email": [m.span() for m in EMAIL.finditer(text)],
        "ip": [m.span() for m in IP.finditer(text) if all(int(p) <= 255 for p in m[0].split("."))],
        "card": [m.span() for m in CARD.finditer(text) if 16 <= len(digits(m[0])) <= 19 and pii.luhn(digits(m[0]))],
        "phone": [m.span() for m in PHONE.finditer(text) if 8 <= len(digits(m[0])) <= 15],
    }


def test_base_spans(spark):
    r = random.Random(3)
    for _ in range(15_000):
        text = "".join(r.choice("a1.@-_+ (25)é") for _ in range(r.randint(0, 40)))
        assert pii.base_spans(text) == slow_base(text), text
    for row in table(spark, SMALL, "documents").collect():
        assert pii.base_spans(row.text) == slow_base(row.text)
    assert pii.luhn("4111111111111111") and not pii.luhn("4111111111111112")


def test_field_adds_what_patterns_miss(spark):
    weights = dict(pii.model())
    hit, all_, extra = 0, 0, 0
    for text, gold in pii.sentences(200, seed=77):
        base = pii.base_spans(text)
        got = set(pii.added_spans(text, weights, base)) | {(k, *s) for k in pii.KINDS for s in base[k]}
        hit, all_, extra = hit + len(got & set(gold)), all_ + len(gold), extra + len(got - set(gold))
    assert hit >= 0.9 * all_ and extra <= 0.1 * all_
    rows = docs(spark, [(11, "call (212) 555-0187 now", "a"), (12, "bob [at] mail [dot] com é +1 202 555 0188", "a"), (13, "2024-01-02 9.5 12345678901234567890", "a")] + AWKWARD[:2])
    got = {r.id: r for r in pii.find_private(rows).collect()}
    assert got[11].spans == "phone:5:19" and got[11].n_phone == 0
    assert got[12].n_phone == 1 and got[12].spans == "email:0:23,phone:26:41"
    assert got[13].spans == got[1].spans == got[2].spans == "" and got[13].base_sha256 == hashlib.sha256(b"").hexdigest()
    assert pii.find_private(docs(spark, [])).count() == 0


# --- op 8 and op 9


def test_leaks(spark):
    items = [(i, prose(n)) for i, n in enumerate([60, 40, 25, 12, 3])] + [(9, ""), (10, None)]
    bench = spark.createDataFrame(items, "item_id bigint, text string")
    clean = [prose(120) for _ in range(5)]
    rows = [(i, f"{c[:200]} {items[i][1]} {c}", "s") for i, c in enumerate(clean)]
    rows += [(10, edited(items[0][1], 1), "s"), (11, items[1][1].upper().replace(" ", ",\n"), "s"), (20, clean[0], "s"), (21, " ".join(items[0][1].split()[:20]), "s"), (31, None, "s"), (32, "", "s")]
    got = {(r.doc_id, r.item_id): r.similarity for r in decontaminate.contaminated(docs(spark, rows), bench).collect()}
    assert {(0, 0), (1, 1), (2, 2), (3, 3), (4, 4), (10, 0), (11, 1)} <= set(got) and all(d < 20 for d, _ in got)
    assert got[0, 0] == 1.0 and 0.8 <= got[10, 0] < 1
    split = decontaminate.contaminated(docs(spark, rows), bench, index_bytes=100)  # several passes find the same
    assert {(r.doc_id, r.item_id) for r in split.collect()} == set(got)
    left = {r.doc_id for r in decontaminate.drop_contaminated(docs(spark, rows), bench).collect()}
    assert left == {20, 21, 31, 32}
    assert decontaminate.contaminated(docs(spark, []), bench).count() == 0
    assert decontaminate.contaminated(docs(spark, rows), bench.limit(0)).count() == 0


def test_windows_against_brute_force():
    r = random.Random(5)
    items = [(i, prose(r.choice([12, 20, 35, 60]), r).encode()) for i in range(40)]
    index = decontaminate.Benchmark.of(items, 5, 0.8, decontaminate.RADIUS)
    truth = found = 0
    for _ in range(150):
        i, item = r.choice(items)
        text = f"{prose(r.randint(0, 30), r)} {edited(item.decode(), r.choice([0, 1, 1, 2]), r)} {prose(r.randint(0, 30), r)}".encode()
        codes = decontaminate.shingle_codes(decontaminate.word_codes(text))
        want = set()
        for j, other in items:
            own = decontaminate.shingle_codes(decontaminate.word_codes(other))
            target = Counter(own.tolist())
            if any(decontaminate.weighted_jaccard(Counter(codes[p : p + len(own)].tolist()), target) >= 0.8 for p in range(max(1, len(codes) - len(own) + 1))):
                want.add(j)
        got = {h[0] for h in index.hits(text)}
        assert got <= want
        truth, found = truth + len(want), found + len(want & got)
    assert truth > 50 and found == truth


def test_licenses(spark):
    text = "Intro.\nReleased under the MIT License.\nLicensed under CC BY-NC 4.0.\n" + "word " * 200 + "This work is licensed under the GNU General Public License, version 3. " + "tail " * 100
    got = licenses.scan_licenses(docs(spark, [(1, text, "a"), (2, "the license plate; Apache helicopter", "a"), (3, None, "a"), (4, "Licensed under the Apache License, Version 1.1.", "a")])).collect()
    assert [(r.doc_id, r.line, r.license) for r in got] == [(1, 1, "MIT"), (1, 2, "CC-BY-NC-4.0"), (1, 3, "GPL-3.0")]
    for name, notice, _ in licenses.NOTICES:
        assert licenses.Scanner().scan(notice.encode())[0][1].license == name, notice
    given = table(spark, SMALL, "documents")
    named = {r.doc_id for r in given.where(F.lower("text").rlike("licensed under|the mit license")).collect()}
    assert {r.doc_id for r in licenses.scan_licenses(given).collect()} == named


# --- pipeline


def test_pipeline_stages(spark):
    import corpus_pipeline as cp

    rows = table(spark, SMALL, "documents")
    labels, bench = table(spark, SMALL, "labels"), table(spark, SMALL, "benchmark")
    model = quality_rules.train(rows, labels)
    one = cp.quality_rules(spark, rows, SMALL)
    want = {r.id for r in quality_rules.score_rules(rows, model).where("kept").collect()}
    assert {r.doc_id for r in one.collect()} == want and one.columns == list(cp.COLUMNS)
    two = cp.near_dedup(spark, one, SMALL).cache()
    kept, text = {r.doc_id for r in two.collect()}, {r.doc_id: r.text for r in one.collect()}
    sets = {i: {tuple(t.lower().split()[k : k + 5]) for k in range(max(1, len(t.split()) - 4))} for i, t in text.items()}
    ids = sorted(text)
    linked = {i: [j for j in ids if j != i and len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])] for i in ids}
    for i in ids:
        if not linked[i]:
            assert i in kept  # clean documents stay
        assert i in kept or any(j < i for j in linked[i])
    for i in kept:
        assert not [j for j in linked[i] if j in kept]
    three = cp.decontamination(spark, two, SMALL)
    gone = kept - {r.doc_id for r in three.collect()}
    assert gone == {r.doc_id for r in decontaminate.contaminated(two, bench).collect()}
    four = cp.mixing(spark, three, SMALL).cache()
    copies = Counter(r.doc_id for r in four.collect())
    assert max(copies.values()) <= 2 and four.columns == list(cp.COLUMNS)
    five = cp.sharding(spark, four, SMALL).collect()
    sizes = Counter(r.shard for r in five)
    assert sum(sizes.values()) == four.count() and max(sizes.values()) - min(sizes.values()) <= 1
    whole = cp.run(spark, SMALL)
    assert Counter((r.doc_id, r.shard, r.slot) for r in whole.collect()) == Counter((r.doc_id, r.shard, r.slot) for r in five)
    for _, stage in cp.STAGES:
        assert stage(spark, rows.limit(0), SMALL).count() == 0
