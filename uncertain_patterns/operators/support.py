"""Expected support of patterns: by definition, and by routes that cost less.

In one graph it is the probability that at least one of the pattern's edge sets (clauses) exists; over a database it is
the mean of these (linearity of expectation).
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from uncertain_patterns.functions.probability import exact_cost, product_of, sampling_cost
from uncertain_patterns.operators.match import clauses, embeddings_of
from uncertain_patterns.operators.model import MOST_WORLD_EDGES, possible_worlds
from uncertain_patterns.operators.patterns import Code

EPS = DELTA = 0.4
MOST_RELEVANT_EDGES = 20

# ---- by definition


def exact_support(hosts: DataFrame, n: int) -> DataFrame:
    """(pid, sup): share of graphs that hold a pattern; hosts: (pid, graph_id)."""
    return hosts.groupBy("pid").agg((F.countDistinct("graph_id") / F.lit(n)).alias("sup"))


def by_worlds(spark, codes: dict[int, Code], adj: DataFrame, edges: DataFrame) -> DataFrame:
    """(pid, graph_id, esup): the definition: every world of a graph is matched, weights of hosting ones are summed.

    A graph has 2^edges worlds.  Of graphs with more than MOST_WORLD_EDGES edges, the worlds of the edges that take part in
    an embedding are summed instead (the others change nothing); more than MOST_RELEVANT_EDGES of these raise an error.
    """
    sizes = edges.groupBy("graph_id").agg(F.count("*").alias("n"))
    small = edges.join(sizes.where(F.col("n") <= MOST_WORLD_EDGES), "graph_id", "left_semi")
    large = adj.join(sizes.where(F.col("n") > MOST_WORLD_EDGES), "graph_id", "left_semi")
    worlds = possible_worlds(small)
    in_world = worlds.select("graph_id", "world", F.explode("eids").alias("eid"))
    # a world is a graph by itself
    world_adj = adj.join(in_world, ["graph_id", "eid"]).withColumn("graph_id", F.struct("graph_id", "world"))
    hosts = embeddings_of(spark, codes, world_adj).select("pid", F.col("graph_id.graph_id").alias("graph_id"), F.col("graph_id.world").alias("world")).distinct()
    literal = hosts.join(worlds, ["graph_id", "world"]).groupBy("pid", "graph_id").agg(F.sum("prob").alias("esup"))
    relevant = evaluate(clauses(embeddings_of(spark, codes, large)), 0.1, "exact", exact_route="worlds", closed=False)
    return literal.unionByName(relevant.select("pid", "graph_id", "esup"))


def per_database(per_graph: DataFrame, n: int) -> DataFrame:
    """(pid, esup): mean over the database."""
    return per_graph.groupBy("pid").agg((F.sum("esup") / F.lit(float(n))).alias("esup"))


def distribution_by_worlds(database_worlds: DataFrame, hosts: DataFrame, n: int) -> DataFrame:
    """(s, prob): law of the support over possible databases; hosts: (db_world, k) graphs hosting the pattern."""
    counted = database_worlds.join(hosts, "db_world", "left").groupBy("db_world", "prob").agg(F.coalesce(F.sum("k"), F.lit(0)).alias("k"))
    return counted.groupBy((F.col("k") / n).alias("s")).agg(F.sum("prob").alias("prob"))


def distribution(per_graph: DataFrame, n: int, bucket_graphs: int = 256) -> DataFrame:
    """(pid, k, prob): law of the number of hosting graphs.  Graphs are independent, so it is the convolution of one
    coin each: folded within buckets of about ``bucket_graphs`` graphs, whose laws are then put together two by two in
    rounds; graphs without the pattern add nothing.  A law has a number for each possible count, so the last row of a
    pattern holds as many as its list has graphs."""

    @F.pandas_udf("array<double>")
    def fold(coins: pd.Series) -> pd.Series:
        return coins.map(lambda ps: _convolve_all([np.array([1 - p, p]) for p in ps]))

    @F.pandas_udf("array<double>")
    def convolve(laws: pd.Series) -> pd.Series:
        return laws.map(lambda ls: _convolve_all([np.asarray(x, float) for x in ls]))

    counts = per_graph.groupBy("pid").agg(F.ceil(F.count("*") / bucket_graphs).alias("buckets"))
    most = counts.agg(F.max("buckets")).first()[0] or 1
    bucket = F.pmod(F.xxhash64("graph_id"), F.col("buckets"))
    laws = per_graph.join(counts, "pid").groupBy("pid", bucket.alias("b")).agg(F.array_sort(F.collect_list("esup")).alias("ps")).select("pid", "b", fold("ps").alias("law"))
    while most > 1:
        laws = laws.groupBy("pid", F.floor(F.col("b") / 2).alias("b")).agg(F.sort_array(F.collect_list(F.struct("b", "law"))).alias("ls")).select("pid", "b", convolve(F.transform("ls", lambda x: x["law"])).alias("law"))
        most = -(-most // 2)
    return laws.select("pid", F.posexplode("law").alias("k", "prob")).where(F.col("k") <= n)


def _convolve_all(laws: list[np.ndarray]) -> np.ndarray:
    """Two by two, by the fast Fourier transform where both are long."""
    while len(laws) > 1:
        laws = [_convolve(a, b) for a, b in zip(laws[::2], laws[1::2])] + laws[len(laws) - len(laws) % 2 :]
    return laws[0]


def _convolve(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    if min(len(a), len(b)) < 512:
        return np.convolve(a, b)
    n = len(a) + len(b) - 1
    size = 1 << (n - 1).bit_length()
    return np.clip(np.fft.irfft(np.fft.rfft(a, size) * np.fft.rfft(b, size), size)[:n], 0.0, 1.0)


# ---- one pattern in one graph, as column expressions


def clause_probability(clause: Column) -> Column:
    return F.aggregate(clause, F.lit(1.0), lambda a, e: a * e["p"])


def closed_form(c: Column) -> Column:
    """Expected support where an expression gives it, else null: one clause is a product; disjoint clauses are a
    noisy-or; two or three are inclusion and exclusion."""
    at = lambda i: F.get(c, F.lit(i))
    joint = lambda *cs: clause_probability(F.array_distinct(F.flatten(F.array(*cs))))
    p = [clause_probability(at(i)) for i in range(3)]
    two = p[0] + p[1] - joint(at(0), at(1))
    three = p[0] + p[1] + p[2] - joint(at(0), at(1)) - joint(at(0), at(2)) - joint(at(1), at(2)) + joint(at(0), at(1), at(2))
    disjoint = F.size(F.array_distinct(F.flatten(c))) == F.size(F.flatten(c))
    any_of = 1 - F.aggregate(c, F.lit(1.0), lambda a, x: a * (1 - clause_probability(x)))
    return F.when(F.size(c) == 1, p[0]).when(disjoint, any_of).when(F.size(c) == 2, two).when(F.size(c) == 3, three)


# ---- one pattern in one graph, in Python: clauses are sets of numbers, with a probability for each


def exact_factor(sets: frozenset[frozenset[int]], p: np.ndarray, known: dict | None = None) -> float:
    """Independent parts apart; else on and off the most frequent edge."""
    known = {} if known is None else known
    if frozenset() in sets:
        return 1.0
    if not sets:
        return 0.0
    if sets in known:
        return known[sets]
    least = [s for s in sets if not any(t < s for t in sets)]
    parts: list[tuple[set[int], list[frozenset[int]]]] = []
    for s in least:
        touching = [q for q in parts if q[0] & s]
        parts = [q for q in parts if not q[0] & s]
        parts.append((set(s).union(*(q[0] for q in touching)), [s, *(x for q in touching for x in q[1])]))
    if len(parts) > 1:
        out = 1 - math.prod(1 - exact_factor(frozenset(part), p, known) for _, part in parts)
    elif len(least) == 1:
        out = math.prod(p[e] for e in least[0])
    else:
        counts: dict[int, int] = {}
        for s in least:
            for e in s:
                counts[e] = counts.get(e, 0) + 1
        e = max(counts, key=lambda x: (counts[x], -x))
        on, off = frozenset(s - {e} for s in least), frozenset(s for s in least if e not in s)
        out = p[e] * exact_factor(on, p, known) + (1 - p[e]) * exact_factor(off, p, known)
    known[sets] = out
    return out


def exact_worlds(sets: frozenset[frozenset[int]], p: np.ndarray) -> float:
    """Sum over the worlds of the relevant edges."""
    used = sorted(set().union(*sets))
    if len(used) > MOST_RELEVANT_EDGES:
        raise ValueError(f"more than {MOST_RELEVANT_EDGES} relevant edges")
    place = {e: k for k, e in enumerate(used)}
    worlds = np.arange(1 << len(used))
    hit = np.zeros(len(worlds), bool)
    for s in sets:
        mask = sum(1 << place[e] for e in s)
        hit |= worlds & mask == mask
    weight = np.ones(len(worlds))
    for e, k in place.items():
        weight *= np.where(worlds >> k & 1, p[e], 1 - p[e])
    return float(weight[hit].sum())


def exact_incl_excl(sets: frozenset[frozenset[int]], p: np.ndarray) -> float:
    """Inclusion and exclusion over the clauses."""
    listed, total = list(sets), 0.0

    def go(k: int, union: frozenset[int], sign: int) -> None:
        nonlocal total
        for i in range(k, len(listed)):
            u = union | listed[i]
            total += sign * math.prod(p[e] for e in u)
            go(i + 1, u, -sign)

    go(0, frozenset(), 1)
    return total


def union_sample(sets: frozenset[frozenset[int]], p: np.ndarray, eps: float, delta: float, min_sup: float, seed: int) -> float:
    """Sampled probability of a union.  Clauses are drawn by weight and completed to worlds; a draw counts if its clause
    is the first that the world satisfies.  With a total weight over one, plain worlds are cheaper.  The number of draws
    keeps an interval of width eps * min_sup with probability 1 - delta (Hoeffding)."""
    listed = sorted(sets, key=sorted)
    weights = np.array([math.prod(p[e] for e in s) for s in listed])
    z = float(weights.sum())
    if z == 0:
        return 0.0
    half = eps * min_sup / 2
    rounds = max(1, math.ceil(min(1.0, z * z) * math.log(2 / delta) / (2 * half * half)))
    rng = np.random.default_rng(seed)
    used = np.array(sorted(set().union(*sets)))
    has = np.array([[e in s for e in used] for s in listed])
    hits = done = 0
    while done < rounds:
        k = min(rounds - done, max(1, 2_000_000 // (len(used) * len(listed))))
        world = rng.random((k, len(used))) < p[used]
        if z > 1:
            hits += int((~(has[None] & ~world[:, None]).any(2)).any(1).sum())
        else:
            drawn = rng.choice(len(listed), k, p=weights / z)
            world |= has[drawn]
            satisfied = ~(has[None] & ~world[:, None]).any(2)
            hits += int((satisfied.argmax(1) == drawn).sum())
        done += k
    estimate = hits / rounds * (1.0 if z > 1 else z)
    return float(min(max(estimate, weights.max()), min(1.0, z)))


ROUTES = {"factor": exact_factor, "worlds": exact_worlds, "incl_excl": exact_incl_excl}


def evaluate_sets(clauses: list[tuple[int, ...]], probability: dict[int, float], min_sup: float, evaluator: str = "hybrid", eps: float = EPS, delta: float = DELTA, seed: int = 42) -> tuple[float, str]:
    """Expected support of one pattern in one graph, from its distinct edge sets, and the route: closed where one set is
    all there is or sets are disjoint, else exact or sampled as ``evaluate`` chooses."""
    x, used = len(clauses), [e for c in clauses for e in c]
    if x == 1:
        return math.prod(probability[e] for e in clauses[0]), "closed"
    edges = sorted(set(used))
    if len(edges) == len(used):
        return 1 - math.prod(1 - math.prod(probability[e] for e in c) for c in clauses), "closed"
    place = {e: k for k, e in enumerate(edges)}
    sets, p = frozenset(frozenset(place[e] for e in c) for c in clauses), np.array([probability[e] for e in edges])
    exact = {"exact": True, "sampled": False, "edges>30": len(edges) <= 30, "hybrid": x < 64 and 2.0 ** (x - 5) / x <= math.log(2 / delta) / (eps * min_sup) ** 2}[evaluator]
    return (exact_factor(sets, p), "exact") if exact else (union_sample(sets, p, eps, delta, min_sup, seed), "sampled")


def evaluate_one(clauses: list[list[dict]], min_sup: float, evaluator: str = "hybrid", eps: float = EPS, delta: float = DELTA, seed: int = 42) -> float:
    """The same of clauses as rows have them."""
    probability = {int(e["eid"]): float(e["p"]) for c in clauses for e in c}
    return evaluate_sets([tuple(int(e["eid"]) for e in c) for c in clauses], probability, min_sup, evaluator, eps, delta, seed)[0]


def _sets(flat: np.ndarray, sizes: np.ndarray) -> frozenset[frozenset[int]]:
    out, at = [], 0
    for k in sizes:
        out.append(frozenset(int(e) for e in flat[at : at + k]))
        at += k
    return frozenset(out)


def exact_udf(route: str = "factor"):
    evaluate = ROUTES[route]

    @F.pandas_udf("double")
    def run(batches: Iterator[tuple[pd.Series, ...]]) -> Iterator[pd.Series]:
        for flat, sizes, probs in batches:
            yield pd.Series([evaluate(_sets(f, s), np.asarray(p, float)) for f, s, p in zip(flat, sizes, probs)], dtype=float)

    return run


def sampled_udf(eps: float, delta: float, min_sup: float):
    @F.pandas_udf("double")
    def run(batches: Iterator[tuple[pd.Series, ...]]) -> Iterator[pd.Series]:
        for flat, sizes, probs, seeds in batches:
            yield pd.Series([union_sample(_sets(f, s), np.asarray(p, float), eps, delta, min_sup, int(seed) % 2**63) for f, s, p, seed in zip(flat, sizes, probs, seeds)], dtype=float)

    return run


def evaluate(pairs: DataFrame, min_sup: float, evaluator: str = "hybrid", eps: float = EPS, delta: float = DELTA, seed: int = 42, exact_route: str = "factor", closed: bool = True) -> DataFrame:
    """``pairs`` (pid, graph_id, clauses, x, ...) with ``esup`` and ``route``: closed, exact or sampled.

    hybrid: the cheaper by the cost model; exact, sampled: always; edges>30: sampled where more than 30 edges matter.
    Pairs with a closed form never leave the JVM.
    """
    all_edges = F.array_sort(F.array_distinct(F.flatten("clauses")))
    exact = {
        "exact": F.lit(True),
        "sampled": F.lit(False),
        "hybrid": exact_cost(F.col("x").cast("double")) <= sampling_cost(min_sup, eps, delta),
        "edges>30": F.size(all_edges) <= 30,
    }[evaluator]
    form = closed_form(F.col("clauses")) if closed else F.lit(None).cast("double")
    out = pairs.withColumn("_closed", form).withColumn("route", F.when(F.col("_closed").isNotNull(), "closed").when(exact, "exact").otherwise("sampled"))
    eids = F.transform(all_edges, lambda e: e["eid"])
    flat = F.transform(F.flatten("clauses"), lambda e: (F.array_position(eids, e["eid"]) - 1).cast("int"))
    args = (flat, F.transform("clauses", lambda c: F.size(c)), F.transform(all_edges, lambda e: e["p"]))
    ready = out.where("route = 'closed'").withColumn("esup", F.col("_closed"))
    if evaluator != "sampled":
        ready = ready.unionByName(out.where("route = 'exact'").withColumn("esup", exact_udf(exact_route)(*args)))
    if evaluator != "exact":
        seeds = F.xxhash64("pid", "graph_id", F.lit(seed))
        ready = ready.unionByName(out.where("route = 'sampled'").withColumn("esup", sampled_udf(eps, delta, min_sup)(*args, seeds)))
    return ready.drop("_closed")


def expected_support(spark, codes: dict[int, Code], adj: DataFrame, min_sup: float = 0.1, **options) -> DataFrame:
    """(pid, graph_id, esup, x, route) of each pattern in each graph that holds it."""
    return evaluate(clauses(embeddings_of(spark, codes, adj)), min_sup, **options).select("pid", "graph_id", "esup", "x", "route")


def product_bound(p_keys: Column) -> Column:
    """Bound of an expected support from the index alone: the product over the pattern's edges of their keys' probability."""
    return product_of(p_keys)
