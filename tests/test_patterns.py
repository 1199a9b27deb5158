"""Codes against growth at every vertex and against permutations; text form."""

import random

import pytest

from uncertain_patterns.operators.patterns import direct_subpatterns, grow, is_canonical, labels, least_code, multiplicities, parse_text, path_pairs, single_edge, to_text

TRIPLES = [("A", "A", "x"), ("A", "B", "x"), ("A", "B", "y"), ("B", "B", "x")]


def everywhere(codes, triples):
    out = set()
    for c in codes:
        name = labels(c)
        joined = {frozenset((i, j)) for i, j, *_ in c}
        for lu, lv, le in triples:
            for a, b in {(lu, lv), (lv, lu)}:
                for i in (i for i in name if name[i] == a):
                    out.add(least_code((*c, (i, len(name), a, (le, 0), b))))
                    out |= {least_code((*c, (i, j, a, (le, 0), b))) for j in name if name[j] == b and j != i and frozenset((i, j)) not in joined}
    return out


def test_growth_is_complete_and_without_doubles():
    frontier = {k: single_edge(t) for k, t in enumerate(TRIPLES)}
    for _ in range(3):
        codes = [c for _, c in grow(frontier, TRIPLES, apriori=False)]
        assert len(codes) == len(set(codes)) and set(codes) == everywhere(frontier.values(), TRIPLES)
        assert all(is_canonical(c) for c in codes)
        frontier = dict(enumerate(codes))


def test_code_does_not_depend_on_numbering():
    rnd = random.Random(1)
    frontier = {k: single_edge(t) for k, t in enumerate(TRIPLES)}
    codes = [c for _, c in grow(dict(enumerate(c for _, c in grow(frontier, TRIPLES))), TRIPLES)]
    for c in codes:
        places = list(labels(c))
        rnd.shuffle(places)
        edges = [(places[i], places[j], a, le, b) if rnd.random() < 0.5 else (places[j], places[i], b, (le[0], -le[1]), a) for i, j, a, le, b in c]
        rnd.shuffle(edges)
        assert least_code(tuple(edges)) == c


@pytest.mark.parametrize("text", ["(A)-[p]-(B)", "(A)-[p]-(B)-[q]-(A)", "(B)<[p](A),[p](A),[q](A)>", "(A)-[p]-(B)-[p]-(C)-[q]-*", "(A)-[p]->(B)"])
def test_text_round_trip(text):
    assert to_text(parse_text(text)) == text


def test_paths_subpatterns_and_multiplicities():
    star = parse_text("(B)<[p](A),[p](A),[q](A)>")
    assert path_pairs(star) == {(2, "A", "A")}
    assert {to_text(c) for c in direct_subpatterns(star)} == {"(A)-[p]-(B)-[p]-(A)", "(A)-[p]-(B)-[q]-(A)"}
    assert multiplicities(star) == {("A", "B", "p"): 2, ("A", "B", "q"): 1}
    triangle = parse_text("(A)-[p]-(B)-[p]-(C)-[q]-*")
    assert (2, "A", "B") in path_pairs(triangle)  # also joined by an edge
