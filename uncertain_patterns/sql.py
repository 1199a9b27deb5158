"""What SQL sees of a database: views, scalar functions, table functions.

``register`` makes the views up_edges, up_edge_index, up_patterns, the functions up_cost and up_cbr, and the table
functions up_possible_worlds, up_subpatterns and up_grow_pattern.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from uncertain_patterns.operators.index import Index, label_triples
from uncertain_patterns.operators.mine import Mined
from uncertain_patterns.operators.model import MOST_WORLD_EDGES
from uncertain_patterns.operators.patterns import direct_subpatterns, grow, parse_text, to_text
from uncertain_patterns.operators.support import DELTA, EPS

_COST = f"least({math.log(2 / DELTA)}D / pow({EPS}D * min_sup, 2), pow(2, x - 5) / x)"


@udtf(returnType="world bigint, prob double, holds boolean")
class PossibleWorlds:
    """Worlds of the edges of a clause list (one array of {eid, p} an embedding): the probabilities of those that hold an
    embedding sum up to its expected support.  More than 16 edges are an error."""

    def eval(self, clauses: list) -> Iterator[tuple[int, float, bool]]:
        sets = [{e["eid"] for e in c} for c in clauses or []]
        p = {e["eid"]: e["p"] for c in clauses or [] for e in c}
        if len(p) > MOST_WORLD_EDGES:
            raise ValueError(f"{len(p)} edges imply too many worlds")
        eids = sorted(p)
        for world in range(1 << len(eids)):
            kept = {e for k, e in enumerate(eids) if world >> k & 1}
            yield world, math.prod(p[e] if e in kept else 1 - p[e] for e in eids), any(s <= kept for s in sets)


@udtf(returnType="code string")
class Subpatterns:
    """Connected patterns with one edge less, of a path, cycle or star in text form."""

    def eval(self, code: str) -> Iterator[tuple[str]]:
        for c in sorted(direct_subpatterns(parse_text(code))):
            yield (to_text(c),)


@udtf(returnType="code string")
class GrowPattern:
    """Canonical children of a path, cycle or star by label triples (an array of {lu, lv, le})."""

    def eval(self, code: str, triples: list) -> Iterator[tuple[str]]:
        parent = parse_text(code)
        directed = any(le[1] for *_, le, _ in parent)
        for _, c in grow({0: parent}, {(t["lu"], t["lv"], t["le"]) for t in triples or []}, directed, apriori=False):
            yield (to_text(c),)


def register(spark: SparkSession, index: Index | None = None, mined: Mined | None = None) -> None:
    """The functions, and the views of what is given."""
    if index is not None:
        index.labelled.createOrReplaceTempView("up_edges")
        names = label_triples(index.labelled, index.directed)
        index.edges.join(names, "key").select("lu", "lv", "le", "graph_id", "p_key", "n_edges").createOrReplaceTempView("up_edge_index")
    if mined is not None:
        mined.patterns().createOrReplaceTempView("up_patterns")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION up_cost(x DOUBLE, min_sup DOUBLE) RETURNS DOUBLE RETURN {_COST}")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION up_cbr(x DOUBLE, bound DOUBLE, min_sup DOUBLE) RETURNS DOUBLE RETURN {_COST} / bound")
    for name, made in (("up_possible_worlds", PossibleWorlds), ("up_subpatterns", Subpatterns), ("up_grow_pattern", GrowPattern)):
        spark.udtf.register(name, made)
