"""Patterns: canonical codes, growth, text form.  Patterns are few and live on the driver.

A code is a tuple of edges (i, j, label of i, edge label, label of j) in the order of a depth-first walk: i < j finds a
new vertex j from one of the walk's current path, i > j closes a cycle from its end.  Of all walks of a pattern the least
code, by the order below, is canonical; all its prefixes are canonical too, so each pattern grows from one parent.
In directed patterns the edge label is the pair (label, way), way 1 along the edge and -1 against it; otherwise it is
(label, 0).
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

Edge = tuple[int, int, str, tuple[str, int], str]
Code = tuple[Edge, ...]
Triple = tuple[str, str, str]


def rank(e: Edge) -> tuple:
    """Order of edges that may follow the same prefix: cycles first, then new vertices from the end of the path up."""
    i, j, li, le, lj = e
    return (0, j, le) if i > j else (1, -i, li, le, lj)


def right_path(code: Code) -> list[int]:
    """Vertices of the walk's current path, from its end to the root."""
    path = [max(max(i, j) for i, j, *_ in code)]
    for i, j, *_ in reversed(code):
        if i < j and j == path[-1]:
            path.append(i)
    return path


def links(code: Code) -> dict[int, list[tuple[int, tuple[str, int], int]]]:
    """Neighbours (vertex, edge label seen from here, number of the edge) by vertex."""
    out: dict[int, list] = {}
    for k, (i, j, _, (le, way), _) in enumerate(code):
        out.setdefault(i, []).append((j, (le, way), k))
        out.setdefault(j, []).append((i, (le, -way), k))
    return out


def labels(code: Code) -> dict[int, str]:
    return {v: lab for i, j, li, _, lj in code for v, lab in ((i, li), (j, lj))}


def least_code(code: Code) -> Code:
    """The canonical code: all walks that are least so far are carried along, and the least next edge is kept."""
    near, name = links(code), labels(code)
    starts = [(name[a], le, name[b], a, b, k) for a in near for b, le, k in near[a]]
    first = min(s[:3] for s in starts)
    out: list[Edge] = [(0, 1, *first)]
    walks = [((a, b), frozenset([k])) for *head, a, b, k in starts if tuple(head) == first]
    while len(out) < len(code):
        path, found = right_path(tuple(out)), []
        for seen, used in walks:
            place = {v: i for i, v in enumerate(seen)}
            end = path[0]
            for b, le, k in near[seen[end]]:
                if k not in used and b in place and place[b] in path:
                    found.append(((end, place[b], name[seen[end]], le, name[b]), seen, used | {k}))
            for i in path:
                for b, le, k in near[seen[i]]:
                    if b not in place:
                        found.append(((i, len(seen), name[seen[i]], le, name[b]), (*seen, b), used | {k}))
        best = min(rank(f[0]) for f in found)
        kept = [f for f in found if rank(f[0]) == best]
        out.append(kept[0][0])
        walks = list({(seen, used) for _, seen, used in kept})
    return tuple(out)


def is_canonical(code: Code) -> bool:
    return least_code(code) == code


def single_edge(triple: Triple, directed: bool = False) -> Code:
    lu, lv, le = triple
    return least_code(((0, 1, lu, (le, 1 if directed else 0), lv),))


def triple_of(e: Edge) -> Triple:
    """Label triple of a code's edge, its vertex labels in order (or along the edge)."""
    _, _, li, (le, way), lj = e
    one, two = (lj, li) if way < 0 or way == 0 and lj < li else (li, lj)
    return (one, two, le)


def extensions(code: Code, triples: Iterable[Triple], directed: bool = False) -> Iterator[Edge]:
    """Edges by which a canonical code may grow, with frequent triples only."""
    name, path = labels(code), right_path(code)
    new, end = len(name), path[0]
    joined = {frozenset((i, j)) for i, j, *_ in code}
    ways = (1, -1) if directed else (0,)
    for lu, lv, le in triples:
        for way in ways:
            for a, b in {(lu, lv), (lv, lu)} if not directed else {(lu, lv) if way > 0 else (lv, lu)}:
                for i in path:
                    if name[i] == a:
                        yield (i, new, a, (le, way), b)
                for j in path[1:]:
                    if name[end] == a and name[j] == b and frozenset((end, j)) not in joined:
                        yield (end, j, a, (le, way), b)


def direct_subpatterns(code: Code) -> set[Code]:
    """Canonical codes of the connected patterns with one edge less."""
    out = set()
    for k in range(len(code)):
        rest = [e for i, e in enumerate(code) if i != k]
        if not rest:
            continue
        reached, grown = {rest[0][0]}, True
        while grown:
            more = {v for i, j, *_ in rest for v in (i, j) if (i in reached) != (j in reached)}
            grown = bool(more - reached)
            reached |= more
        if all(i in reached for i, *_ in rest):
            out.add(least_code(tuple(rest)))
    return out


def grow(frontier: dict[int, Code], triples: Iterable[Triple], directed: bool = False, apriori: bool = True, observed: dict[int, set[Triple]] | None = None) -> list[tuple[int, Code]]:
    """(parent's id, child) of each canonical child, once; with ``apriori``, only children whose direct subpatterns are all
    in the frontier; with ``observed``, a parent grows by its own triples only."""
    by_label: dict[str, set[Triple]] = {}
    for t in triples:
        for label in t[:2]:
            by_label.setdefault(label, set()).add(t)
    known, out = set(frontier.values()), []
    for pid, code in frontier.items():
        near = set().union(*(by_label.get(label, ()) for label in labels(code).values()))
        if observed is not None:
            near &= observed.get(pid, set())
        for edge in set(extensions(code, near, directed)):
            child = (*code, edge)
            if is_canonical(child) and (not apriori or direct_subpatterns(child) <= known):
                out.append((pid, child))
    return sorted(out, key=lambda c: c[1])


def path_pairs(code: Code, l_max: int = 3, directed: bool = False) -> set[tuple[int, str, str]]:
    """(length, la, lb) of each simple path of length 2..l_max."""
    near, name, out = links(code), labels(code), set()

    def walk(path: tuple[int, ...]) -> None:
        if len(path) > 2:
            a, b = name[path[0]], name[path[-1]]
            out.add((len(path) - 1, a, b) if directed else (len(path) - 1, *sorted((a, b))))
        if len(path) <= l_max:
            for b, (_, way), _ in near[path[-1]]:
                if b not in path and (not directed or way > 0):
                    walk((*path, b))

    for v in near:
        walk((v,))
    return out


def multiplicities(code: Code) -> dict[Triple, int]:
    out: dict[Triple, int] = {}
    for e in code:
        out[triple_of(e)] = out.get(triple_of(e), 0) + 1
    return out


# ---- text form: paths and cycles as (A)-[p]-(B), stars with three arms or more as (B)<[p](A),[q](A)>, others by their code


def to_text(code: Code) -> str:
    near, name = links(code), labels(code)
    bond = lambda le: f"-[{le[0]}]{'-' if le[1] == 0 else '->' if le[1] > 0 else '<-'}"
    degrees = [len(near[v]) for v in near]
    if max(degrees) <= 2:
        texts = []
        for v in near:
            if len(near[v]) == 1 or min(degrees) == 2:
                for start in range(len(near[v])):
                    text, at, used = f"({name[v]})", v, set()
                    step = near[v][start]
                    while step:
                        used.add(step[2])
                        at = step[0]
                        text += bond(step[1]) + (f"({name[at]})" if at != v else "*")
                        step = next((s for s in near[at] if s[2] not in used), None)
                    texts.append(text)
        return min(texts)
    if len(code) == max(degrees):
        centre = max(near, key=lambda v: len(near[v]))
        return f"({name[centre]})<{','.join(sorted(f'[{le[0]}]' + {0: '', 1: '>', -1: '<'}[le[1]] + f'({name[b]})' for b, le, _ in near[centre]))}>"
    return " ".join(f"{i}:({li})-[{le[0]}]{'' if le[1] == 0 else '>' if le[1] > 0 else '<'}-{j}:({lj})" for i, j, li, le, lj in code)


def parse_text(text: str) -> Code:
    """Canonical code of a path, cycle or star in text form; labels must not hold brackets of that form."""
    import re

    vertex, bond = r"\(([^()]*)\)", r"-\[([^\[\]]*)\](->|<-|-)"
    ways = {"-": 0, "->": 1, "<-": -1}
    if m := re.fullmatch(vertex + r"<(.*)>", text, re.S):
        arms = re.findall(r"\[([^\[\]]*)\]([<>]?)\(([^()]*)\)", m[2])
        return least_code(tuple((0, k + 1, m[1], (le, {"": 0, ">": 1, "<": -1}[way]), b) for k, (le, way, b) in enumerate(arms)))
    names, bonds = re.findall(vertex, text), re.findall(bond, text)
    closed = text.endswith("*")
    if not names or len(bonds) != len(names) - (not closed):
        raise ValueError(f"{text!r} is no pattern")
    edges = []
    for k, (le, way) in enumerate(bonds):
        j = (k + 1) % len(names)
        edges.append((k, j, names[k], (le, ways[way]), names[j]))
    return least_code(tuple(edges))
