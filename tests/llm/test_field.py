"""The field on sentences that no generator made, its dynamic program against all segmentations, and base spans in it."""

import random
from itertools import combinations

from blocktrail.llm import pii
from tests.llm.test_native import docs

WRITTEN = [
    ("For details call 030 1234567 before noon.", [("phone", "030 1234567")]),
    ("Our London office: tel 0044 20 7946 0958, ask for Jane.", [("phone", "0044 20 7946 0958")]),
    ("You can phone (212) 555-0187 or leave a note.", [("phone", "(212) 555-0187")]),
    ("Call us at 415-555-0132 today!", [("phone", "415-555-0132")]),
    ("Telefon: 0221/4567890, Fax: 0221/4567899", [("phone", "0221/4567890"), ("phone", "0221/4567899")]),
    ("mobile 06 12 34 56 78 (evenings only)", [("phone", "06 12 34 56 78")]),
    ("Write to jane.doe [at] example [dot] org for a copy.", [("email", "jane.doe [at] example [dot] org")]),
    ("bob(at)mail(dot)net is the address", [("email", "bob(at)mail(dot)net")]),
    ("send email to carol at example dot com please", [("email", "carol at example dot com")]),
    ("reach me {dave} or eve{at}host{dot}org", [("email", "eve{at}host{dot}org")]),
    ("amex card 3782 822463 10005 was declined", [("card", "3782 822463 10005")]),
    ("The order 212-555-0187-22 shipped on Monday.", []),
    ("Invoice no 415-555-0132 is overdue.", []),
    ("ISBN 978-3-16-148410-0 is out of print.", []),
    ("It happened on 2024-01-02 at 10:30, not on 12/11/2023.", []),
    ("The population was 1234567 in 1999 and 7654321 in 2009.", []),
    ("tracking id 9400 1000 0000 0000 0000 00", []),
    ("We met at noon at the station dot the i's later.", []),
    ("Values 10 20 30 40 50 60 70 80 90 100 were read.", []),
    ("See section 12.34.5678 of the standard.", []),
    ("The score was 21-15, 19-21, 21-18 and the gate 12 345 678.", []),
    ("serial 378282246310006 is not a card", []),
]


def test_written_sentences():
    weights = dict(pii.model())
    hit = want = extra = 0
    for text, gold in WRITTEN:
        got = {(k, text[a:b]) for k, a, b in pii.added_spans(text, weights, pii.base_spans(text))}
        hit, want, extra = hit + len(got & set(gold)), want + len(gold), extra + len(got - set(gold))
    assert hit >= 0.85 * want and extra <= 2, (hit, want, extra)


def brute(n, ends, forced, weights):
    """The highest score over all sets of spans that do not overlap one another or a forced one."""
    spans = [(i, j, pii._score(weights, f)) for j, held in ends.items() for i, _, f in held]
    fixed = [(i, j) for j, i in forced.items()]
    best = 0.0
    for size in range(1, min(4, len(spans)) + 1):
        for chosen in combinations(spans, size):
            every = sorted([(i, j) for i, j, _ in chosen] + fixed)
            if all(a[1] <= b[0] for a, b in zip(every, every[1:])):
                best = max(best, sum(s for *_, s in chosen))
    return best


def test_best_path_against_all_segmentations():
    weights, r = dict(pii.model()), random.Random(2)
    tried = 0
    for text, _ in pii.sentences(400, seed=31):
        base = [s for spans in pii.base_spans(text).values() for s in spans] if r.random() < 0.5 else []
        base = sorted(base)[:1]
        tokens, ends, forced = pii.lattice(text, base)
        if not ends or sum(map(len, ends.values())) > 24:
            continue
        path = pii.best_path(len(tokens), ends, forced, weights)
        assert abs(sum(s for *_, s in path) - brute(len(tokens), ends, forced, weights)) < 1e-9
        assert all(b <= i or j <= a for i, j, *_ in path for b, a in ((j2, i2) for j2, i2 in forced.items()))
        tried += 1
    assert tried > 100


def test_base_spans_are_fixed_and_long_texts_whole(spark):
    weights = dict(pii.model())
    text = "ip 10.0.0.1 and +1 202 555 0188 call 030 1234567 " * 2000 + "x" * 200_000 + " bob [at] mail [dot] com " + "1 " * 50_000
    base = pii.base_spans(text)
    more = pii.added_spans(text, weights, base)
    assert len(base["ip"]) == len(base["phone"]) == 2000
    assert [text[a:b] for k, a, b in more if k == "email"] == ["bob [at] mail [dot] com"]
    fixed = sorted(s for spans in base.values() for s in spans)
    spans = sorted([(a, b) for _, a, b in more] + fixed)
    assert all(a[1] <= b[0] for a, b in zip(spans, spans[1:]))
    assert sum(text[a:b] == "030 1234567" for _, a, b in more) == 2000
    rows = docs(spark, [(1, None, "a"), (1, None, "a"), (2, "call 030 1234567", "a")]).withColumnsRenamed({"lang": "spans", "shard": "n_email"})
    assert [(r.id, r.spans) for r in pii.find_private(rows).collect()] == [(1, ""), (1, ""), (2, "phone:5:16")]
