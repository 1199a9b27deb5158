"""Miners: level by level, all candidates of a level at once.

``frequent_patterns`` runs the indexed miner, the scan-all baseline, the naive one or the exact-graph one; all give the
same patterns (exactly evaluated).  Candidates and decisions are few and live on the driver; embeddings and lists are
staged tables.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from functools import partial, reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from uncertain_patterns.operators import ladder, match, passes, schedule, support
from uncertain_patterns.operators.batches import Evaluator
from uncertain_patterns.operators.index import Index, build_index, edge_tails, label_triples
from uncertain_patterns.operators.model import certain
from uncertain_patterns.operators.patterns import Code, Triple, grow, labels, single_edge, to_text, triple_of
from uncertain_patterns.plans.staging import small_table, staged
from uncertain_patterns.schema import TOLERANCE, GraphDB


#: The route of a graph in a list that does not hold the pattern.
NO_MATCH = "none"


@dataclass(frozen=True)
class Options:
    """``plan``: waves (graphs by cost and benefit, until the candidate is decided), all (every pair is evaluated) or
    sequential (one after the other).  ``evaluator`` of the decisions: hybrid (the cheaper by the cost model), exact,
    sampled or edges>30.  ``complete``: the sums of frequent patterns are finished, exactly; without, they are where the
    decision fell.  ``observed``: a pattern grows only by triples that meet it in enough of its graphs.  ``paths``: the
    path index of whole graphs, or of the edges of frequent triples only, made for this run (graphs of many paths).
    ``matcher``: state or refine search a graph as a whole, join extends the embeddings of parents.  ``traversal``: level
    (all candidates of a size at once) or depth (the children of one pattern at a time, descendants first: more jobs,
    but the lists of one branch only; a child's other subpatterns may not be decided yet, so they are not asked)."""

    max_edges: int = 8
    rungs: ladder.Rungs = field(default_factory=ladder.Rungs)
    evaluator: str = "hybrid"
    plan: str = "waves"
    order: str = "cbr"
    eps: float = support.EPS
    delta: float = support.DELTA
    seed: int = 42
    matcher: str = "state"
    apriori: bool = True
    complete: bool = True
    observed: bool = False
    paths: str = "whole"
    traversal: str = "level"


@dataclass
class Decision:
    """What became of a candidate: its stage (empty, count, bound: dropped by the index; evaluated or frequent), list
    lengths by rung, bound; graphs matched (``n_tests``) and evaluated (``n_eval``, of these ``n_sampled`` by sampling)
    until it was decided, graphs matched to complete its sum, and the outcome."""

    code: Code
    stage: str
    n_edge: int = 0
    n_path: int = 0
    ub: float | None = None
    n_tests: int = 0
    n_hosts: int = 0
    n_eval: int = 0
    n_sampled: int = 0
    n_complete: int = 0
    esup_low: float = 0.0
    esup_high: float = 0.0
    frequent: bool = False


@dataclass
class Mined:
    """Decisions of all candidates, level by level; ``n``: graphs.  Infrequent candidates that are told by their number only:
    ``n_others``, each with ``tests_each``."""

    spark: SparkSession
    n: int
    decisions: list[Decision]
    n_others: int = 0
    tests_each: int = 0

    def frequent(self) -> list[Decision]:
        return [d for d in self.decisions if d.frequent]

    def patterns(self) -> DataFrame:
        """(code, n_edges, esup) of the frequent patterns, esup rounded to 6."""
        rows = [(to_text(d.code), len(d.code), round(d.esup_low, 6)) for d in self.frequent()]
        return self.spark.createDataFrame(rows, "code string, n_edges bigint, esup double")

    def table(self) -> DataFrame:
        """Every decision as a row."""
        rows = [(to_text(d.code), len(d.code), d.stage, d.n_edge, d.n_path, d.ub, d.n_tests, d.n_hosts, d.n_eval, d.n_sampled, d.n_complete, d.esup_low, d.esup_high, d.frequent) for d in self.decisions]
        return self.spark.createDataFrame(rows, "code string, n_edges bigint, stage string, n_edge bigint, n_path bigint, ub double, n_tests bigint, n_hosts bigint, n_eval bigint, n_sampled bigint, n_complete bigint, esup_low double, esup_high double, frequent boolean")

    def tests(self) -> int:
        """(pattern, graph) pairs sent to the matcher to decide; single edges need none with an index."""
        return sum(d.n_tests for d in self.decisions) + self.n_others * self.tests_each

    def n_candidates(self) -> int:
        return len(self.decisions) + self.n_others


def first_level(index: Index, min_sup: float) -> tuple[list[Decision], dict[Triple, int]]:
    """Single-edge patterns, decided by the index alone: their expected support in a graph is the key's probability."""
    need = min_sup * index.n - TOLERANCE
    sums = index.edges.groupBy("key").agg(F.sum("p_key").alias("s"), F.count("*").alias("k")).where(F.col("s") >= need)
    lu, lv = (F.col("lu"), F.col("lv")) if index.directed else (F.least("lu", "lv"), F.greatest("lu", "lv"))
    names = index.labelled.groupBy("key").agg(F.first(F.struct(lu.alias("lu"), lv.alias("lv"), F.col("label").alias("le"))).alias("t"))
    decisions, keys = [], {}
    for r in names.join(sums, "key").select("key", "t.*", "s", "k").orderBy("lu", "lv", "le").collect():
        triple = (r["lu"], r["lv"], r["le"])
        keys[triple] = r["key"]
        esup = r["s"] / index.n
        decisions.append(Decision(single_edge(triple, index.directed), "closed", r["k"], r["k"], esup, 0, r["k"], esup_low=esup, esup_high=esup, frequent=True))
    return decisions, keys


def indexed(index: Index, min_sup: float, options: Options | None = None) -> Mined:
    """The indexed miner.  A level: grow codes, intersect lists, climb the ladder, then match and evaluate the graphs of
    each list in their order until the candidate is decided."""
    o = options or Options()
    spark, n = index.spark, index.n
    if n == 0:
        return Mined(spark, 0, [])
    if passes_do(index, min_sup, o):
        return by_passes(index, min_sup, o)
    decisions, keys = first_level(index, min_sup)
    frontier = dict(enumerate(d.code for d in decisions))
    mined = Mined(spark, n, decisions)
    if not frontier or o.max_edges < 2:
        return mined
    frequent_keys = small_table(spark, [(keys[triple_of(d[0])], pid) for pid, d in frontier.items()], "key bigint, pid int")
    # only edges of frequent triples can be in a frequent pattern
    adj = staged(index.adj.join(frequent_keys.select("key"), "key", "left_semi"), "adjacency")
    entries = index.edges.join(edge_tails(index.labelled), ["key", "graph_id"]) if o.rungs.tight_bound else index.edges
    edges = staged(entries.join(frequent_keys.select("key"), "key", "left_semi"), "postings")
    lists = staged(edges.join(frequent_keys, "key").select("pid", "graph_id", F.col("p_key").alias("bound"), F.col("n_edges").cast("bigint").alias("x")), "lists")
    paths_of = index if o.paths == "whole" else index.of_edges(adj)
    path_lists = staged(ladder.path_lists(paths_of), "paths") if o.rungs.use_paths else None
    ends = small_table(spark, [(k, label) for t, k in keys.items() for label in {*t[:2]}], "key bigint, label string")
    at_ends = staged(edges.select("graph_id", "key").join(ends, "key"), "ends") if o.observed else None
    # with whole sums every embedding of a frequent pattern is known, and its children grow from these
    grows = o.matcher == "join" and o.complete
    embeddings = match.first_embeddings(adj, match.steps(spark, [(pid, -1, c) for pid, c in frontier.items()])) if grows else None
    graphs = staged(match.graph_rows(adj), "graphs") if o.matcher != "join" else adj
    todo = _branches(o, frontier, lists, embeddings)
    while todo:
        frontier, lists, embeddings = todo.pop()
        if len(next(iter(frontier.values()))) >= o.max_edges:
            continue
        seen = _observed(spark, frontier, lists, at_ends, keys, min_sup * n - TOLERANCE) if o.observed else None
        grown = [(cid, pid, code) for cid, (pid, code) in enumerate(grow(frontier, keys, index.directed, o.apriori and o.traversal == "level", seen))]
        if not grown:
            continue
        cands = ladder.candidates(spark, grown, keys, index.l_max, index.directed)
        if o.rungs.use_edges:
            pairs = ladder.intersect(lists, cands, edges)
        else:
            every = cands.select("cid", "mult").withColumn("n_edges", F.lit(1 << 30))
            pairs = lists.select("graph_id").distinct().crossJoin(every).select("cid", "graph_id", F.lit(1.0).alias("bound"), F.lit(ladder.MOST_EMBEDDINGS).cast("bigint").alias("x"), "n_edges", "mult")
        left, report = ladder.climb(staged(pairs, "intersected"), cands, path_lists, paths_of.shape, n, min_sup, o.rungs)
        state = {cid: schedule.Progress(r.bound, r.n_path) for cid, r in report.items() if r.stage == "match" and r.n_path}
        found, embeddings, lists, frontier = decide(spark, grown, left, state, embeddings, graphs, n, min_sup, o)
        for cid, d in found.items():
            r = report.get(cid)
            if r is None:
                d.stage = "empty"
                continue
            d.n_edge, d.n_path, d.ub = r.n_edge, r.n_path, r.bound / n if r.stage != "count" and r.n_path else None
            d.stage = r.stage if r.stage != "match" else "frequent" if d.frequent else "evaluated"
        mined.decisions += [found[cid] for cid, _, _ in grown]
        todo += _branches(o, frontier, lists, embeddings)
    return mined


def passes_do(index: Index, min_sup: float, o: Options) -> bool:
    """Whether sums by candidate, or by part of its list, are all that is needed of the graphs."""
    plain = o.plan in ("all", "waves") and o.order == "cbr" and o.matcher == "state" and o.traversal == "level" and o.paths == "whole"
    made = index.summary == "exact" or index.given is not None
    return plain and made and o.rungs == ladder.Rungs() and not index.directed and index.l_max <= 3 and min_sup * index.n > TOLERANCE


def single_edges(index: Index, min_sup: float) -> list[Decision]:
    """Single-edge patterns as ``first_level`` decides them, by a pass over the graphs."""
    found = passes.single_edges(index).where(F.col("s") >= min_sup * index.n - TOLERANCE).collect()
    rows = sorted(((r["lu"], r["lv"], r["le"]), r["s"] / index.n, r["k"]) for r in found)
    return [Decision(single_edge(triple), "closed", k, k, esup, 0, k, esup_low=esup, esup_high=esup, frequent=True) for triple, esup, k in rows]


def by_passes(index: Index, min_sup: float, o: Options) -> Mined:
    """The indexed miner by passes over the graphs: one a level for the ladder and, for the lists that it leaves, one for their
    order and one for each wave (one in all without waves); the driver gets the sums of each candidate."""
    n, need = index.n, min_sup * index.n - TOLERANCE
    mined = Mined(index.spark, n, single_edges(index, min_sup))
    frontier = dict(enumerate(d.code for d in mined.decisions))
    triples = [triple_of(d.code[0]) for d in mined.decisions]
    evaluate = Evaluator(min_sup, o.evaluator, o.eps, o.delta, o.seed)
    stops: dict[Code, int] = {}
    while frontier and len(next(iter(frontier.values()))) < o.max_edges:
        grown = [(cid, pid, code) for cid, (pid, code) in enumerate(grow(frontier, triples, index.directed, o.apriori))]
        if not grown:
            break
        order = passes.Order(min_sup, o.eps, o.delta, dict(stops))
        report = passes.climb(index, grown, min_sup, o.rungs, order)
        if o.observed:
            grown = [(cid, pid, code) for cid, pid, code in grown if cid in report and report[cid].n_edge >= need]
        left = {cid: code for cid, _, code in grown if (r := report.get(cid)) and r.stage == "match" and r.n_path}
        state = {cid: schedule.Progress(report[cid].bound, report[cid].n_path) for cid in left}
        at = _waves(index, left, state, need, order, evaluate, o)
        exact: dict[int, float] = {}
        if o.complete and o.evaluator != "sampled":
            inexact = {cid: left[cid] for cid, p in state.items() if p.low >= need and p.routes["sampled"]}
            if inexact:
                exact = {r["pid"]: r["s"] for r in passes.sums(index, inexact, Evaluator(0.1, "exact"), order=order).collect()}
        frontier = {}
        for cid, _, code in grown:
            d = Decision(code, "empty")
            mined.decisions.append(d)
            if (r := report.get(cid)) is None:
                continue
            d.stage, d.n_edge, d.n_path = r.stage if r.stage != "match" else "evaluated", r.n_edge, r.n_path
            d.ub = r.bound / n if r.stage != "count" and r.n_path else None
            if cid in left:
                p = state[cid]
                d.n_tests, d.n_complete, d.n_sampled = p.decided_at or 0, p.seen - (p.decided_at or 0), p.routes["sampled"]
                d.n_hosts = d.n_eval = p.seen - p.routes[NO_MATCH]
                d.esup_low, d.esup_high, d.frequent = p.low / n, p.high() / n, p.low >= need
                if cid in exact:
                    d.esup_low = d.esup_high = exact[cid] / n
                    d.frequent = exact[cid] >= need
            if d.frequent:
                d.stage, frontier[cid] = "frequent", code
                if state[cid].seen < state[cid].n_list:
                    stops[code] = at[cid]
    return mined


def _waves(index: Index, left: dict[int, Code], state: dict[int, schedule.Progress], need: float, order: passes.Order, evaluate: Evaluator, o: Options) -> dict[int, int]:
    """Bring the progress of each candidate to its decision, and give the last part that was looked at.  A wave ends with the
    first part after which the bounds allow a decision, and at least doubles what was seen; with whole sums, the rest of a
    frequent pattern is one wave."""
    at: dict[int, int] = {}
    short = o.plan != "waves" or all(p.n_list <= schedule.FIRST_WAVE for p in state.values())
    parts = {} if short or not left else passes.order_of(index, left, order)
    goes_on = lambda p: not p.decided(need) or o.complete and p.low >= need and p.seen < p.n_list
    while undecided := [cid for cid, p in state.items() if goes_on(p)]:
        spans = {} if short else {cid: (at.get(cid), schedule.next_stop(state[cid], need, *parts[cid], at.get(cid))) for cid in undecided}
        for r in passes.sums(index, {cid: left[cid] for cid in undecided}, evaluate, order=order, spans=spans).collect():
            p = state[r["pid"]]
            p.low, p.left, p.seen = p.low + r["s"], p.left - r["bound"], p.seen + r["n"]
            p.routes["sampled"] += r["n_sampled"]
            p.routes[NO_MATCH] += r["n"] - r["n_hosts"]
        at.update({cid: upto for cid, (_, upto) in spans.items()})
        for p in state.values():
            if p.decided_at is None and p.decided(need):
                p.decided_at = p.seen
    return at


def _branches(o: Options, frontier: dict[int, Code], lists: DataFrame, embeddings: DataFrame | None) -> list[tuple[dict[int, Code], DataFrame, DataFrame | None]]:
    """What is grown together: the whole frontier, or each of its patterns, the first one last (it is taken first)."""
    if o.traversal == "level":
        return [(frontier, lists, embeddings)] if frontier else []
    of = lambda df, pid: None if df is None else df.where(F.col("pid") == pid)
    return [({pid: frontier[pid]}, of(lists, pid), of(embeddings, pid)) for pid in sorted(frontier, key=frontier.get, reverse=True)]


def _observed(spark: SparkSession, frontier: dict[int, Code], lists: DataFrame, at_ends: DataFrame, keys: dict[Triple, int], need: float) -> dict[int, set[Triple]]:
    """By pattern, the triples that meet it in enough graphs."""
    vertex_labels = small_table(spark, [(pid, label) for pid, c in frontier.items() for label in set(labels(c).values())], "pid int, label string")
    triple, out = {k: t for t, k in keys.items()}, {}
    for r in ladder.observed_extensions(lists, vertex_labels, at_ends, need).collect():
        out.setdefault(r["pid"], set()).add(triple[r["key"]])
    return out


def decide(spark: SparkSession, grown: list[tuple[int, int, Code]], left: DataFrame, state: dict[int, schedule.Progress], embeddings: DataFrame | None, graphs: DataFrame, n: int, min_sup: float, o: Options) -> tuple[dict[int, Decision], DataFrame | None, DataFrame, dict[int, Code]]:
    """Decide candidates on their lists ``left`` (pid, graph_id, bound, x), and make the next level's lists and frontier
    (and, for the join matcher with whole sums, embeddings).  Graphs are matched only when a wave asks for them."""
    need, codes = min_sup * n - TOLERANCE, {cid: code for cid, _, code in grown}
    found = {cid: Decision(code, "evaluated") for cid, code in codes.items()}
    embedded: list[DataFrame] = []
    evaluated: list[DataFrame] = []

    def searched(pairs: DataFrame) -> DataFrame:
        """(pid, graph_id, bound, x, esup, route, clauses) of the pairs; no x where the graph does not hold the pattern."""
        if o.matcher != "join":
            found_there = match.search_pairs(codes, graphs, pairs, evaluator_of(o, min_sup), o.matcher, o.plan == "sequential")
            return pairs.select("pid", "graph_id", "bound").join(found_there, ["pid", "graph_id"], "left")
        asked = pairs.select(F.col("pid").alias("cid"), "graph_id")
        new = match.embeddings_of(spark, codes, graphs, asked) if embeddings is None else match.extend(embeddings, match.steps(spark, grown), graphs, asked)
        embedded.append(staged(new, "embeddings"))
        both = staged(pairs.select("pid", "graph_id", "bound").join(match.clauses(embedded[-1]), ["pid", "graph_id"], "left"), "matched")
        hosts = support.evaluate(both.where("x IS NOT NULL"), min_sup, o.evaluator, o.eps, o.delta, o.seed)
        return hosts.unionByName(both.where("x IS NULL").withColumns({"esup": F.lit(None).cast("double"), "route": F.lit(None).cast("string")}).select(hosts.columns))

    def evaluate(pairs: DataFrame) -> DataFrame:
        columns = ("pid", "graph_id", "bound", "x", F.when(F.col("x").isNull(), 0.0).otherwise(F.least("esup", "bound")).alias("esup"), F.coalesce("route", F.lit(NO_MATCH)).alias("route"), "clauses")
        evaluated.append(staged(searched(pairs).select(*columns), "evaluated"))
        return evaluated[-1]

    if o.plan != "waves" or all(p.n_list <= schedule.FIRST_WAVE for p in state.values()):
        # every list is one wave, in which the order does not matter
        ranks = left.withColumn("rank", F.lit(1))
        schedule.waves(ranks, state, need, evaluate, first=1 + max((p.n_list for p in state.values()), default=0))
    else:
        ranks = staged(schedule.ranked(left, min_sup, o.order, o.eps, o.delta).select("pid", "graph_id", "bound", "x", "rank"), "ranks")
        schedule.waves(ranks, state, need, evaluate, finish=o.complete)
    for pid, p in state.items():
        d = found[pid]
        d.n_tests, d.n_complete, d.n_sampled = p.decided_at or 0, p.seen - (p.decided_at or 0), p.routes["sampled"]
        d.n_hosts = d.n_eval = p.seen - p.routes[NO_MATCH]
        d.esup_low, d.esup_high, d.frequent = p.low / n, p.high() / n, p.low >= need
    hosts = _union(evaluated).where(F.col("route") != NO_MATCH) if evaluated else None
    if o.plan == "sequential" and hosts is not None:
        order = schedule.ranked(hosts.drop("esup", "route"), min_sup, o.order, o.eps, o.delta)
        for r in schedule.sequential(order, min_sup, n, o.evaluator, o.eps, o.delta, o.seed).collect():
            found[r["pid"]].n_eval = r["n_eval"]
            if not o.complete:
                d = found[r["pid"]]
                d.frequent, d.esup_low, d.esup_high = r["frequent"], r["esup_low"], r["esup_high"]
    if o.complete and o.evaluator != "sampled":
        _exactly(hosts, found, need, n)
    frontier = {cid: code for cid, code in codes.items() if found[cid].frequent}
    kept = small_table(spark, [(cid,) for cid in frontier] or [(-1,)], "pid int")
    lists = (left.limit(0) if hosts is None else hosts.join(kept, "pid", "left_semi")).select("pid", "graph_id", "bound", F.col("x").cast("bigint").alias("x"))
    if o.complete or o.plan != "waves":
        # graphs without the pattern leave its list
        return found, (_union(embedded).join(kept, "pid", "left_semi") if embedded and o.complete else None), lists, frontier
    stops = small_table(spark, [(cid, state[cid].seen) for cid in frontier] or [(-1, 0)], "pid int, seen bigint")
    unseen = ranks.join(stops, "pid").where(F.col("rank") > F.col("seen")).select("pid", "graph_id", "bound", F.col("x").cast("bigint").alias("x"))
    return found, None, lists.unionByName(unseen), frontier


def evaluator_of(o: Options, min_sup: float) -> match.Evaluator:
    return partial(_evaluated, min_sup, o.evaluator, o.eps, o.delta, o.seed)


def _evaluated(min_sup: float, evaluator: str, eps: float, delta: float, seed: int, sets: list[tuple[int, ...]], probability: dict[int, float], salt: int) -> tuple[float, str]:
    return support.evaluate_sets(sets, probability, min_sup, evaluator, eps, delta, seed ^ salt)


def _union(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def _exactly(hosts: DataFrame | None, found: dict[int, Decision], need: float, n: int) -> None:
    """Sums of the patterns found frequent, with what was sampled for the decision evaluated exactly; a pattern that is
    below the threshold after all is dropped."""
    inexact = [cid for cid, d in found.items() if d.frequent and d.n_sampled]
    if not inexact:
        return
    sampled = hosts.where("route = 'sampled'").join(small_table(hosts.sparkSession, [(cid,) for cid in inexact], "pid int"), "pid", "left_semi")
    exact = support.evaluate(sampled.withColumn("sampled", F.col("esup")).drop("esup", "route"), 0.1, "exact")
    for r in exact.groupBy("pid").agg(F.sum(F.least("esup", "bound") - F.col("sampled")).alias("change")).collect():
        d = found[r["pid"]]
        d.esup_low = d.esup_high = d.esup_low + r["change"] / n
        d.frequent = d.esup_low * n >= need


def scan_all(index: Index, min_sup: float, options: Options | None = None, singles: bool = True) -> Mined:
    """The baseline: the same candidates, each searched for in every graph from scratch, single edges too; no index, no
    lists, no bounds, no schedule.  The tests reported are the searches that the tasks counted.  Without ``singles``,
    infrequent single edges (there may be as many as edges) are told by their number only."""
    o = options or Options()
    spark, n = index.spark, index.n
    mined = Mined(spark, n, [])
    if n == 0:
        return mined
    if o.matcher in ("state", "join"):
        return _scan_by_passes(index, min_sup, o, singles)
    need = min_sup * n - TOLERANCE
    triples = {tuple(r)[1:] for r in label_triples(index.labelled, index.directed).collect()}
    frontier = {pid: single_edge(t, index.directed) for pid, t in enumerate(sorted(triples))}
    graphs, k = staged(match.graph_rows(index.adj), "graphs"), 1
    while frontier and k <= o.max_edges:
        tested = staged(match.test_every_graph(frontier, graphs, evaluator_of(o, min_sup), "state" if o.matcher == "join" else o.matcher), "tested")
        made = tested.where("pid = -1").agg(F.count("*"), F.sum("n_tests")).first()
        sums = tested.where("pid >= 0")
        found = {pid: Decision(code, "evaluated", n_tests=(made[1] or 0) // len(frontier)) for pid, code in frontier.items()}
        for r in sums.groupBy("pid").agg(F.sum("esup").alias("s"), F.count("*").alias("k"), F.sum((F.col("route") == "sampled").cast("int")).alias("sampled")).collect():
            d = found[r["pid"]]
            d.n_hosts = d.n_eval = r["k"]
            d.esup_low = d.esup_high = r["s"] / n
            d.n_sampled, d.frequent = r["sampled"], r["s"] >= need
            d.stage = "frequent" if d.frequent else "evaluated"
        mined.decisions += found.values()
        frequent = {pid: code for pid, code in frontier.items() if found[pid].frequent}
        if k == 1:
            triples = {triple_of(c[0]) for c in frequent.values()}
        k += 1
        frontier = dict(enumerate(code for _, code in grow(frequent, triples, index.directed, o.apriori))) if k <= o.max_edges else {}
    return mined


def _scan_by_passes(index: Index, min_sup: float, o: Options, singles: bool) -> Mined:
    """``scan_all`` by a pass over the graphs a level; single edges are searched for all at once."""
    n, need = index.n, min_sup * index.n - TOLERANCE
    found, searched = passes.single_edges(index), index.rows.count()
    if not singles:
        mined = Mined(index.spark, n, [], found.count(), searched)
        found = found.where(F.col("s") >= need)
    else:
        mined = Mined(index.spark, n, [])
    level = sorted((((r["lu"], r["lv"], r["le"]), r["s"], r["k"]) for r in found.collect()), key=lambda r: r[0])
    mined.n_others -= 0 if singles else len(level)
    for triple, s, k in level:
        mined.decisions.append(Decision(single_edge(triple, index.directed), "evaluated", n_tests=searched, n_hosts=k, n_eval=k, esup_low=s / n, esup_high=s / n, frequent=s >= need))
    frequent = {pid: d.code for pid, d in enumerate(mined.decisions) if d.frequent}
    triples, k = {triple_of(c[0]) for c in frequent.values()}, 2
    while frequent and k <= o.max_edges:
        frontier = dict(enumerate(code for _, code in grow(frequent, triples, index.directed, o.apriori)))
        decisions = {pid: Decision(code, "evaluated") for pid, code in frontier.items()}
        for r in passes.scan(index, frontier, Evaluator(min_sup, o.evaluator, o.eps, o.delta, o.seed)).collect() if frontier else []:
            d = decisions[r["pid"]]
            d.n_tests, d.n_hosts, d.n_eval, d.n_sampled = r["n_tests"], r["n_hosts"], r["n_hosts"], r["n_sampled"]
            d.esup_low = d.esup_high = r["s"] / n
            d.frequent = bool(d.n_hosts) and r["s"] >= need
        mined.decisions += decisions.values()
        frequent, k = {pid: code for pid, code in frontier.items() if decisions[pid].frequent}, k + 1
    for d in mined.decisions:
        d.stage = "frequent" if d.frequent else "evaluated"
    return mined


def naive(db: GraphDB, min_sup: float, max_edges: int) -> Mined:
    """All patterns that occur, every graph, every world of it; for tiny databases."""
    index = build_index(db, stage=False)
    spark, n = db.spark, index.n
    decisions, _ = first_level(index, 0.0)
    triples = {triple_of(d.code[0]) for d in decisions}
    frontier, mined = dict(enumerate(d.code for d in decisions)), Mined(spark, n, [])
    while frontier and len(next(iter(frontier.values()))) <= max_edges:
        sums = support.per_database(support.by_worlds(spark, frontier, index.adj, db.edges), n)
        got = {r["pid"]: r["esup"] for r in sums.collect()}
        for pid, code in frontier.items():
            esup = got.get(pid, 0.0)
            mined.decisions.append(Decision(code, "evaluated", n_tests=n, n_eval=n, esup_low=esup, esup_high=esup, frequent=pid in got and esup * n >= min_sup * n - TOLERANCE))
        frontier = dict(enumerate(c for _, c in grow({p: c for p, c in frontier.items() if p in got}, triples, db.directed, False)))
    return mined


def exact_graphs(db: GraphDB, min_sup: float, options: Options | None = None) -> Mined:
    """The miner for exact graphs: every edge taken as certain, so that the expected support is the support."""
    return indexed(build_index(certain(db)), min_sup, options)


def frequent_patterns(db: GraphDB, min_sup: float, method: str = "indexed", options: Options | None = None, **index_options) -> Mined:
    """Frequent patterns of a database by ``method``: indexed, scan_all, naive or exact_graphs."""
    if method == "naive":
        return naive(db, min_sup, (options or Options()).max_edges)
    if method == "exact_graphs":
        return exact_graphs(db, min_sup, options)
    return {"indexed": indexed, "scan_all": scan_all}[method](build_index(db, **index_options), min_sup, options)
