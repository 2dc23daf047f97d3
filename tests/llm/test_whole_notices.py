"""License notices inside running text, over line ends, and beside one another; short parts of unmarked pages."""

import hashlib

from blocktrail.llm import html_text, licenses

WORDS = [hashlib.md5(b"%d" % i).hexdigest()[: 4 + i % 5] for i in range(90)]


def names(text):
    return [(line, m.license) for line, m in licenses.Scanner().scan(text.encode())]


def test_short_notice_in_a_long_line():
    for n in (30, 50, 85):
        before, after = " ".join(WORDS[: n // 2]), " ".join(WORDS[n // 2 : n])
        assert names(f"{before} licensed under the MIT license {after}") == [(0, "MIT")]
        assert names(f"{before} licensed under the Apache License Version 2.0 {after}") == [(0, "Apache-2.0")]


def test_notice_over_line_ends():
    for name, notice, _ in licenses.NOTICES:
        wrapped = "\n * ".join(notice.split())
        assert names(f"a\nb\n * {wrapped}\nend") == [(2, name)]


def test_licenses_beside_one_another():
    mit, apache = "Licensed under the MIT License.", "Licensed under the Apache License, Version 2.0."
    assert [n for _, n in names(f"{mit} {apache}")] == ["MIT", "Apache-2.0"]
    assert [n for _, n in names(f"{mit} {mit}")] == ["MIT", "MIT"]
    assert [n for _, n in names(" ".join(WORDS) + f" {apache} or {mit} " + " ".join(WORDS))] == ["Apache-2.0", "MIT"]


def test_short_parts_of_unmarked_pages():
    long, short = "long " * 80, "item text."
    page = f"<div><p>{long}</p><ul>" + "".join(f"<li>{short}{i}</li>" for i in range(6)) + f"</ul><p>{long}</p></div><div><p>{'short section ' * 8}</p></div>"
    assert html_text.main_text(page).split("\n") == [long.strip(), *(f"{short}{i}" for i in range(6)), long.strip(), ("short section " * 8).strip()]
    assert html_text.main_text("<p>Just this.</p>") == "Just this."
    assert html_text.main_text("<div><a href=1>Home</a></div><p>Text.</p>") == "Text."


def test_runs_of_windows_decide(monkeypatch):
    links = "".join(f"<div><a href={i}>link {i}</a></div>" for i in range(6))
    assert html_text.main_text("<p>One.</p><p><a href=1>Two</a></p><p>Three.</p>") == "One.\nTwo\nThree."
    assert html_text.main_text(f"{links}<p>One.</p>{links}<p>Two.</p>{links}") == "One.\nTwo."
    assert html_text.main_text(f"{links}<article><p>One.</p>{links}</article>{links}<article>Two</article>") == "One.\nlink 0\nlink 1\nlink 2\nlink 3\nlink 4\nlink 5\nTwo"
    monkeypatch.setattr(html_text, "surges", lambda weights: [(0, 1)])
    assert html_text.main_text("<article><p>One.</p><p>Two.</p></article>") == "One."
    assert html_text.main_text("<p>One.</p><p>Two.</p>") == "One."
