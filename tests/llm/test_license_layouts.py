"""Licence notices as they are wrapped in source files, and among other text."""

import textwrap

import pytest

from pairsieve.llm.licenses import normal, TEMPLATES, Scanner

BSD = (
    "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:\n\n"
    "1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.\n\n"
    "2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.\n\n"
    "3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission."
)
FULL = {"MIT": TEMPLATES["MIT"][1].replace(" The above", "\n\nThe above"), "BSD-3-Clause": BSD, "GPL-3.0-or-later": TEMPLATES["GPL-3.0-or-later"][0], "Apache-2.0": TEMPLATES["Apache-2.0"][1]}


def names(text):
    return [x[2] for x in Scanner().scan(text)]


@pytest.mark.parametrize("name", FULL)
@pytest.mark.parametrize("width", [40, 72, 100])
@pytest.mark.parametrize("mark", ["", " * ", "// "])
def test_wrapped_texts(name, width, mark):
    lines = [x for p in FULL[name].split("\n\n") for x in [*textwrap.wrap(p, width), ""]]
    text = "import os\n\n" + "\n".join(mark + x for x in lines) + "\n\ndef f():\n    return 1\n" * 20
    assert names(text) == [name]


PROSE = "alpha beta gamma delta epsilon zeta eta theta iota kappa "


@pytest.mark.parametrize("n", [5, 80, 2000])
@pytest.mark.parametrize("name", TEMPLATES)
def test_notice_within_a_line_of_prose(n, name):
    prose = " ".join((PROSE * 200).split()[:n])
    for text in TEMPLATES[name]:
        assert names(f"{prose}. {text} {prose}.") == [name], text


def test_adjacent_notices_are_found_each():
    short = ["Released under the MIT License.", "Licensed under CC BY 4.0.", "This work is licensed under the GNU Lesser General Public License, version 3.", "This work is licensed under the GNU General Public License, version 3."]
    want = ["MIT", "CC-BY-4.0", "LGPL-3.0-only", "GPL-3.0-only"]
    assert names("\n".join(short)) == want and names(" ".join(short)) == want
    assert names("\n".join(short * 10)) == want * 10
    found = Scanner().scan("\n".join(short))
    assert ["\n".join(short)[a:b] for a, b, *_ in found] == [x.rstrip(".") for x in short]


def test_notice_among_many_hint_lines():
    hints = "\n".join(f"copyright holder number {i} asks for permission and gives no warranty" for i in range(300))
    assert names(f"{hints}\nReleased under the MIT License.\n{hints}") == ["MIT"]


def test_versions_and_later_ones_are_told_apart():
    for name in ("GPL-2.0-only", "GPL-2.0-or-later", "GPL-3.0-only", "GPL-3.0-or-later", "LGPL-3.0-or-later", "LGPL-2.1-or-later", "AGPL-3.0-or-later"):
        for text in TEMPLATES[name]:
            assert names(text) == [name]


def test_long_text_reports_each_notice_once():
    """A notice anywhere in a text of many thousand characters, over every boundary that a window could have."""
    filler = "plain words about permission and a license, said once more. " * 400
    for at in range(0, 9000, 701):
        assert names(filler[:at] + " Licensed under the Apache License, Version 2.0. " + filler[at:]) == ["Apache-2.0"]


@pytest.mark.parametrize("seed", range(6))
def test_confirmed_wordings_match_brute_force(seed):
    """Every template against every span of a text: where some span holds enough of its words in order, a notice of it
    or of a template that saves more there is found, and nowhere else is any."""
    import random

    from pairsieve.llm.licenses import SPREAD, TELLING, WORDING

    rng = random.Random(seed)
    short = {n: tuple(t for t in ts if len(normal(t)) <= 14) for n, ts in TEMPLATES.items()}
    scanner = Scanner({n: ts for n, ts in short.items() if ts})
    pool = [w for n in short for t in short[n] for w in normal(t)] + ["license", "plain", "words"]
    text = []
    for _ in range(4):
        text += rng.choices(pool, k=rng.randrange(6))
        words = normal(rng.choice([t for ts in short.values() for t in ts]))
        if rng.random() < 0.5:
            words.pop(rng.randrange(len(words)))
        if rng.random() < 0.5:
            words.insert(rng.randrange(len(words)), "zzz")
        text += words
    spans = {}
    for k, (name, template, _) in enumerate(scanner.each):
        for a in range(len(text)):
            for b in range(a + 1, min(len(text), a + SPREAD * len(template)) + 1):
                share, missing, _, _ = scanner.differences(template, text[a:b])
                if share >= WORDING and all(w in text[a:b] for w in scanner.telling[k]) and not any(TELLING.fullmatch(w) for w in missing):
                    spans.setdefault(name, []).append((a, b))
    got = [(len(" ".join(text)[:a].split()), len(" ".join(text)[:b].split()), name) for a, b, name, _, _ in scanner.scan(" ".join(text))]
    for a, b, name in got:
        assert any(x < b and a < y for x, y in spans.get(name, [])), (name, text)
    for name, each in spans.items():
        assert all(any(x < b and a < y for a, b, _ in got) for x, y in each), (name, each, got, text)


@pytest.mark.parametrize("name, text", [
    ("LGPL-3.0-only", "work This version under the Lesser plain This zzz work zzz is licensed under zzz the GNU Lesser General Public License, zzz zzz zzz zzz zzz version zzz 3. plain plain version work license"),
    ("CC-BY-SA-4.0", "This Creative Creative plain plain plain plain This zzz work is licensed zzz zzz zzz under a zzz zzz zzz Creative Commons zzz Attribution-ShareAlike zzz 4.0 zzz International License. plain is Commons license"),
    ("CC-BY-4.0", "Available under CC BY 4.0."),
])
def test_places_beside_stray_words_of_a_template(name, text):
    """Stray words around a place that has others put in between, and a place without the word "license"."""
    assert names(text) == [name]


@pytest.mark.parametrize("seed", range(4))
def test_every_span_with_enough_words_in_order_meets_a_notice(seed):
    """Against a count of common words in order that is made here, over every span."""
    import random

    from pairsieve.llm.licenses import SPREAD, TELLING, WORDING

    rng = random.Random(seed)
    short = {n: tuple(t for t in ts if len(normal(t)) <= 11) for n, ts in TEMPLATES.items()}
    scanner = Scanner({n: ts for n, ts in short.items() if ts})
    text = []
    for _ in range(3):
        words = normal(rng.choice([t for ts in short.values() for t in ts]))
        text += rng.choices(words, k=rng.randrange(6)) + ["plain"] * rng.randrange(4)
        for _ in range(rng.randrange(len(words))):
            words.insert(rng.randrange(1, len(words)), "zzz")
        text += words + rng.choices(words, k=rng.randrange(4))
    got = [(len(" ".join(text)[:a].split()), len(" ".join(text)[:b].split())) for a, b, *_ in scanner.scan(" ".join(text))]

    def enough(template, words):
        # the most words in common in order, telling ones first
        row = [(0, 0)] * (len(template) + 1)
        for w in words:
            new = [(0, 0)]
            for j, t in enumerate(template):
                told = bool(TELLING.fullmatch(t))
                new.append(max(row[j + 1], new[j], (row[j][0] + told, row[j][1] + (not told)) if t == w else (0, 0)))
            row = new
        told = sum(bool(TELLING.fullmatch(t)) for t in template)
        return row[-1][0] == told and sum(row[-1]) >= WORDING * len(template)

    for _, template, _ in scanner.each:
        for a in range(len(text)):
            if enough(template, text[a : a + SPREAD * len(template)]):
                b = next(b for b in range(a + 1, len(text) + 1) if enough(template, text[a:b]))
                assert any(x < b and a < y for x, y in got), (template, a, b, got, text)
    assert len(got) >= 1
