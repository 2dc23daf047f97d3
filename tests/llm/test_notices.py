"""Every template in running text against a brute-force search, full license texts as files carry them, and denials."""

import random
import re

import pytest

from blocktrail.llm import licenses
from tests.llm.test_text import prose

SCANNER = licenses.Scanner()


def names(text):
    return [m.license for _, m in SCANNER.scan(text.encode())]


def wrapped(text, width=70, prefix="# "):
    out, line = [], prefix
    for word in text.split():
        if len(line) + len(word) > width:
            out.append(line.rstrip())
            line = prefix
        line += word + " "
    return "\n".join([*out, line.rstrip()])


def brute(text):
    """Templates that stand word for word in the text, the longest of those that overlap."""
    words = re.findall(r"[a-z0-9]+(?:[.-][a-z0-9]+)*", text.lower())
    held = []
    for name, notice, _ in licenses.NOTICES:
        template = re.findall(r"[a-z0-9]+(?:[.-][a-z0-9]+)*", notice.lower())
        held += [(i, i + len(template), name) for i in range(len(words) - len(template) + 1) if words[i : i + len(template)] == template]
    held.sort(key=lambda h: (h[0] - h[1], h[0]))
    taken, out = set(), []
    for a, b, name in held:
        if not taken & set(range(a, b)):
            taken |= set(range(a, b))
            out.append((a, name))
    return [n for _, n in sorted(out)]


def test_all_templates_against_brute_force():
    r = random.Random(6)
    for _ in range(60):
        parts = [prose(r.randint(5, 60), r)]
        for _ in range(r.randint(1, 3)):
            parts += [r.choice(licenses.NOTICES)[1], prose(r.randint(5, 60), r)]
        text = ".\n".join(parts)
        assert names(text) == brute(text), text
        assert names(wrapped(text)) == brute(wrapped(text))


@pytest.mark.parametrize("k", range(len(licenses.NOTICES)))
def test_each_template_wrapped_and_in_a_long_line(k):
    name, notice, _ = licenses.NOTICES[k]
    r = random.Random(k)
    for text in (wrapped(notice), f"{prose(40, r)} {notice} {prose(40, r)}", wrapped(notice, 40, " * ").replace(" * ", "//  "), notice.upper()):
        assert names(text) == [name], text
    words = notice.split()
    if len(words) > 40:  # a few words more and less do not matter
        words.insert(12, "kindly"), words.pop(30)
        assert names(" ".join(words)) == [name]


def test_denials():
    for text in ("This is not licensed under the MIT License.", "It was never released under the MIT License.", "no longer licensed under the Apache License, Version 2.0.", "This work is not licensed under a Creative Commons Attribution 4.0 International License."):
        assert names(text) == [], text
    assert names("Is this free? No. Licensed under the MIT License.") == ["MIT"]
    assert names("Not Apache.\n\nLicensed under the MIT License.") == ["MIT"]
    assert names("This is not licensed under the MIT License. Licensed under the Apache License, Version 2.0.") == ["Apache-2.0"]


def test_texts_beside_one_another():
    full = {n: t for n, t, _ in licenses.NOTICES if len(t) > 600}
    text = "\n\n".join(wrapped(full[n]) for n in ("MIT", "BSD-3-Clause", "ISC"))
    assert names(text) == ["MIT", "BSD-3-Clause", "ISC"]
    assert names(wrapped(full["BSD-2-Clause"])) == ["BSD-2-Clause"]


def test_compression_picks_what_is_aligned(monkeypatch):
    aligned = []
    real = licenses.SequenceMatcher
    monkeypatch.setattr(licenses, "SequenceMatcher", lambda *a, **k: aligned.append(a) or real(*a, **k))
    r = random.Random(2)
    scattered = " ".join(f"{prose(2, r)} {w}" for w in "gnu licensed general 3 public".split())
    assert names(f"{scattered} {prose(30, r)}") == [] and not aligned
    assert names(f"{prose(9, r)} This work is licensed under the GNU General Public License, version 3. {prose(9, r)}") == ["GPL-3.0"] and aligned


def test_compression_loses_no_range(monkeypatch):
    r = random.Random(8)
    texts = []
    for _, notice, _ in licenses.NOTICES:
        for _ in range(4):
            words = notice.split()
            for _ in range(len(words) // 10):  # a tenth of the words go or are new
                at = r.randrange(len(words))
                words.insert(at, prose(1, r)) if r.random() < 0.5 else words.pop(at)
            texts.append(f"{prose(r.randint(1, 60), r)} {r.choice(licenses.NOTICES)[1]} {' '.join(words)} {r.choice(licenses.NOTICES)[1]} {prose(30, r)}")
    got = [names(t) for t in texts]
    monkeypatch.setattr(licenses, "LEAST_TOLD", -9)
    assert got == [names(t) for t in texts]
