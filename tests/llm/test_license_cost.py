"""The licence scan looks for telling words once for all documents and templates."""

import numpy as np

from llm import license_scan, textkernel


def test_cost_of_a_scan_does_not_grow_with_templates_times_documents(monkeypatch):
    calls = []
    isin = np.isin
    monkeypatch.setattr(np, "isin", lambda *a, **k: calls.append(1) or isin(*a, **k))
    scanner = license_scan.Scanner(license_scan.PHRASES, license_scan.TEMPLATES)
    texts = ["this software of the license", "", "released under the MIT License", "licensed under the gnu general public license version 2 only"] * 200
    raw = np.frombuffer("".join(texts).encode(), np.uint8)
    offsets = np.cumsum([0, *map(len, texts)])
    *_, labels, score = scanner.scan(raw, offsets)
    assert labels[:4] == [set(), set(), {"mit"}, {"gpl", "gpl-2.0"}] and labels == labels[:4] * 200
    assert score[1] == 0 and score[2] > 0
    assert len(calls) < len(texts)


def test_shortest_run_from_each_place():
    automaton = license_scan.Automaton("a {{2}} b [[c]] d")
    words = "x a b d a y z b c d a y y y b d".split()
    assert [automaton.match(words, i) for i in range(len(words))] == [None, 4, None, None, 10] + [None] * 11
