"""Candidate spaces of many patterns at once as tables, for graphs of any size.

``cand(pid, u, v)`` holds live candidates. Arcs between candidates are implicit: a candidate's neighbours are found by a
join with the graph's arcs and the (tiny, broadcast) edges of the patterns. A cascade runs in rounds: each looks only at
candidates next to those that died in the round before, and the rounds end in the same sets as a queue would, since fewer
live candidates never mend a broken rule.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.pattern import Pattern, orbits
from ..sources.graph import LabeledGraph
from ..sources.scratch import cut, drop


def pattern_tables(spark: SparkSession, patterns: dict[int, Pattern]) -> tuple[DataFrame, DataFrame, DataFrame]:
    """nodes(pid, u, label), links(pid, u, un, elabel, nlabel) in both directions, demands(pid, u, elabel, nlabel, need):
    a few rows for each pattern of a batch, whatever the graph."""
    nodes = [(i, u, p.vlabels[u]) for i, p in patterns.items() for u in range(p.n)]
    links = [(i, u, w, e, p.vlabels[w]) for i, p in patterns.items() for u in range(p.n) for w, e in p.near(u)]
    needs = [(i, u, e, l, c) for i, p in patterns.items() for u in range(p.n) for (e, l), c in p.demand(u).items()]
    return (
        spark.createDataFrame(nodes, "pid int, u int, label string"),
        spark.createDataFrame(links, "pid int, u int, un int, elabel string, nlabel string"),
        spark.createDataFrame(needs, "pid int, u int, elabel string, nlabel string, need int"),
    )


def label_lists(g: LabeledGraph, nodes: DataFrame) -> DataFrame:
    """cand(pid, u, v) by label alone."""
    return g.vertices.join(F.broadcast(nodes), "label").select("pid", "u", F.col("vid").alias("v"))


def nlf_screen(g: LabeledGraph, cand: DataFrame, demands: DataFrame) -> DataFrame:
    """Candidates with at least as many neighbours of each kind as their pattern vertex has."""
    met = cand.join(F.broadcast(demands), ["pid", "u"]).join(g.nlf.withColumnRenamed("vid", "v"), ["v", "elabel", "nlabel"]).where("n >= need")
    kinds = demands.groupBy("pid", "u").agg(F.count(F.lit(1)).alias("kinds"))
    return met.groupBy("pid", "u", "v").agg(F.count(F.lit(1)).alias("c")).join(F.broadcast(kinds), ["pid", "u"]).where("c = kinds").select("pid", "u", "v")


def build_space(g: LabeledGraph, patterns: dict[int, Pattern], spark: SparkSession) -> DataFrame:
    nodes, _, demands = pattern_tables(spark, patterns)
    return nlf_screen(g, label_lists(g, nodes), demands)


def neighbours(g: LabeledGraph, cand: DataFrame, live: DataFrame, links: DataFrame) -> DataFrame:
    """(pid, u, v, un, elabel, nlabel, vn): for candidates ``cand``, the live candidates next to them along pattern edges."""
    out = cand.join(F.broadcast(links), ["pid", "u"]).join(g.sights.select(F.col("src").alias("v"), "elabel", F.col("dlabel").alias("nlabel"), F.col("dst").alias("vn")), ["v", "elabel", "nlabel"])
    return out.join(live.select("pid", F.col("u").alias("un"), F.col("v").alias("vn")), ["pid", "un", "vn"])


def unsafe(g: LabeledGraph, cand: DataFrame, live: DataFrame, links: DataFrame, rule: str = "both") -> DataFrame:
    """Candidates that break a rule. ``connectivity``: some pattern neighbour has no live candidate next to them;
    ``neighbour``: pattern neighbours of one kind have too few different ones together."""
    kinds = links.groupBy("pid", "u", "elabel", "nlabel").agg(F.count_distinct("un").alias("need"))
    found = neighbours(g, cand, live, links).groupBy("pid", "u", "v", "elabel", "nlabel").agg(F.count_distinct("un").alias("n_u"), F.count_distinct("vn").alias("n_v"))
    ok = {"connectivity": "n_u = need", "neighbour": "n_v >= need", "both": "n_u = need AND n_v >= need"}[rule]
    good = found.join(F.broadcast(kinds), ["pid", "u", "elabel", "nlabel"]).where(ok).groupBy("pid", "u", "v").agg(F.count(F.lit(1)).alias("c"))
    all_kinds = kinds.groupBy("pid", "u").agg(F.count(F.lit(1)).alias("kinds"))
    return cand.join(F.broadcast(all_kinds), ["pid", "u"]).join(good, ["pid", "u", "v"], "left").where("c IS NULL OR c < kinds").select("pid", "u", "v")


def inherit_space(g: LabeledGraph, parents: DataFrame, children: dict[int, tuple[Pattern, int, Pattern]], spark: SparkSession, filtered: bool = True) -> DataFrame:
    """cand(pid, u, v) of patterns grown by one edge, from the live candidates of those that they were grown from. parents:
    (pid, u, v); children: by pid the pattern, its parent's pid and its parent, whose vertices keep their numbers. A new vertex gets its
    label's vertices with enough neighbours of each kind; without a cascade to come, the edge's other end is screened alike."""
    of = spark.createDataFrame([(i, above) for i, (_, above, _) in children.items()], "child int, pid int")
    cand = parents.join(F.broadcast(of), "pid").select(F.col("child").alias("pid"), "u", "v")
    fresh = [(i, p.n - 1, p.vlabels[-1]) for i, (p, _, above) in children.items() if p.n > above.n]
    cand = cand.unionByName(label_lists(g, spark.createDataFrame(fresh, "pid int, u int, label string")))
    ends = new_ends(children)
    touched = spark.createDataFrame([(i, u) for i, us in ends.items() for u in us if not filtered or u >= children[i][2].n], "pid int, u int")
    _, _, demands = pattern_tables(spark, {i: p for i, (p, _, _) in children.items()})
    asked = demands.join(F.broadcast(touched), ["pid", "u"], "left_semi")
    here = cand.join(F.broadcast(touched), ["pid", "u"], "left_semi")
    return cand.join(F.broadcast(touched), ["pid", "u"], "left_anti").unionByName(nlf_screen(g, here, asked))


def new_ends(children: dict[int, tuple[Pattern, int, Pattern]]) -> dict[int, tuple[int, int]]:
    """By pid, the ends of the edge that a pattern has and its parent hasn't."""
    return {i: next((a, b) for a, b, _ in set(p.edges) - set(above.edges)) for i, (p, _, above) in children.items()}


def initial_dead(g: LabeledGraph, cand: DataFrame, links: DataFrame, ends: dict[int, tuple[int, int]], spark: SparkSession) -> DataFrame:
    """Candidates of the ends of each pattern's new edge that break a rule now."""
    at = spark.createDataFrame([(i, u) for i, us in ends.items() for u in us], "pid int, u int")
    return unsafe(g, cand.join(F.broadcast(at), ["pid", "u"], "left_semi"), cand, links)


def cascade(g: LabeledGraph, cand: DataFrame, links: DataFrame, max_rounds: int | None = None, dead: DataFrame | None = None, bars: dict[int, int] | None = None) -> tuple[DataFrame, int]:
    """(live candidates after the last round, rounds). ``dead``: where it begins; every candidate that breaks a rule, unless
    given. ``max_rounds`` may stop early: the sets are then too large, never too small. Patterns with a list no longer than
    their bar take no part in further rounds."""
    live = cut(cand, "live")
    dead = cut(unsafe(g, live, live, links) if dead is None else dead.join(live, ["pid", "u", "v"], "left_semi"), "dead")
    rounds, out = 0, []
    while (max_rounds is None or rounds < max_rounds) and not dead.isEmpty():
        rounds += 1
        after = cut(live.join(dead, ["pid", "u", "v"], "left_anti"), "live")
        if bars:
            sizes = {(r["pid"], r["u"]): r["n"] for r in after.groupBy("pid", "u").agg(F.count(F.lit(1)).alias("n")).collect()}  # a row a pattern vertex
            over = [i for i, n in bars.items() if min((sizes.get((i, r["u"]), 0) for r in _vertices(links, i)), default=0) <= n]
            if over:
                out.append(after.where(F.col("pid").isin(over)))
                bars = {i: n for i, n in bars.items() if i not in over}
                after, dead, links = (df.where(~F.col("pid").isin(over)) for df in (after, dead, links))
        touched = neighbours(g, dead, after, links).select("pid", F.col("un").alias("u"), F.col("vn").alias("v")).distinct()
        live, dead = after, cut(unsafe(g, touched, after, links), "dead")
    for more in out:
        live = live.unionByName(more)
    return live, rounds


def _vertices(links: DataFrame, pid: int) -> list:
    return links.where(F.col("pid") == pid).select("u").distinct().collect()  # a pattern's vertices


#: States of a candidate in a marked space.
OPEN, CONFIRMED = 0, 1


def find_witnesses(g: LabeledGraph, patterns: dict[int, Pattern], starts: dict[int, int], marks: DataFrame, seeds: DataFrame, beam: int | None) -> tuple[DataFrame, DataFrame | None]:
    """(winners, cut off): for each seed (pid, seed) an embedding (pid, seed, emb) that takes the pattern's start vertex to
    it, where one is found; and the seeds for which some were left aside. marks: (pid, u, v, mark) of live candidates.

    Embeddings grow by one vertex a step, along the arcs next to a vertex that is bound, for all patterns in one plan. Of a
    seed's partial embeddings ``beam`` go on, those through open candidates first. A seed that wins nothing and was never
    cut off has no embedding."""
    spark, most = seeds.sparkSession, max(p.n for p in patterns.values())
    first = spark.createDataFrame(list(starts.items()), "pid int, u int")
    emb = F.transform(F.sequence(F.lit(0), F.lit(most - 1)), lambda i: F.when(i == F.col("u"), F.col("seed")))
    rows, aside = seeds.join(F.broadcast(first), "pid").select("pid", "seed", emb.alias("emb")), None
    arcs = g.sights.select("src", "elabel", F.col("dlabel").alias("nlabel"), "dst")
    steps: dict[int, list] = {i: _steps(patterns[i], u) for i, u in starts.items()}
    for k in range(most - 1):
        here = [(i, *s[k][:4]) for i, s in steps.items() if len(s) > k]
        if not here:
            break
        step = spark.createDataFrame(here, "pid int, w int, x int, elabel string, nlabel string")
        grown = rows.join(F.broadcast(step), "pid").withColumn("src", F.element_at("emb", F.col("x") + 1)).join(arcs, ["src", "elabel", "nlabel"])
        grown = grown.where(~F.coalesce(F.array_contains("emb", F.col("dst")), F.lit(False)))
        grown = grown.join(marks.select("pid", F.col("u").alias("w"), F.col("v").alias("dst"), "mark"), ["pid", "w", "dst"])
        for c in range(max(len(s[k][4]) for s in steps.values() if len(s) > k)):  # edges that close a cycle
            closing = spark.createDataFrame([(i, *s[k][4][c]) for i, s in steps.items() if len(s) > k and len(s[k][4]) > c], "pid int, y int, by string")
            asked = grown.join(F.broadcast(closing), "pid").withColumn("at", F.element_at("emb", F.col("y") + 1))
            held = arcs.select(F.col("src").alias("at"), F.col("elabel").alias("by"), "dst")
            grown = grown.join(F.broadcast(closing), "pid", "left_anti").unionByName(asked.join(held, ["at", "by", "dst"], "left_semi").select(*grown.columns))
        new = F.transform("emb", lambda v, i: F.when(i == F.col("w"), F.col("dst")).otherwise(v))
        grown = grown.select("pid", "seed", new.alias("emb"), "mark", F.xxhash64("dst", F.col("seed")).alias("deal"))
        if beam is not None:
            ranked = cut(grown.withColumn("r", F.row_number().over(Window.partitionBy("pid", "seed").orderBy("mark", "deal"))).where(F.col("r") <= beam + 1), "beam")
            left = ranked.where(F.col("r") > beam).select("pid", "seed")
            aside = left if aside is None else aside.unionByName(left)
            grown = ranked.where(F.col("r") <= beam)
        done = spark.createDataFrame([(i,) for i, s in steps.items() if len(s) > k], "pid int")
        rows = rows.join(F.broadcast(done), "pid", "left_anti").unionByName(grown.select("pid", "seed", "emb"))
    return rows.groupBy("pid", "seed").agg(F.min("emb").alias("emb")), aside


def _steps(p: Pattern, start: int) -> list[tuple[int, int, str, str, list[tuple[int, str]]]]:
    """In order of growth: (new vertex, bound neighbour, edge label, new vertex's label, further bound neighbours with the
    labels that they see)."""
    order, out = [start], []
    while len(order) < p.n:
        rest = [w for w in range(p.n) if w not in order and any(x in order for x, _ in p.near(w))]
        w = max(rest, key=lambda w: (sum(x in order for x, _ in p.near(w)), -w))
        bound = [(x, next(e for y, e in p.near(x) if y == w)) for x, _ in p.near(w) if x in order]
        (x, e), *more = bound
        out.append((w, x, e, p.vlabels[w], more))
        order.append(w)
    return out


def supports(g: LabeledGraph, patterns: dict[int, Pattern], cand: DataFrame, bars: dict[int, int], bounded: bool = True, fail_ratio_cut: float = 0.5, use_orbits: bool = True, beam: int = 16, least_seeds: int = 64) -> tuple[dict[int, int], dict[int, int], DataFrame]:
    """(max of support and bar by pid, seeds by pid, marked space) of a batch of patterns, in rounds: a search for witnesses of
    open candidates of one vertex of each pattern, which confirms what the witnesses hold; candidates proven to be in no
    embedding die, and with ``bounded`` a cascade takes what hangs on them. ``bounded``: until floor and ceiling meet, or
    the ceiling is no higher than the bar; otherwise vertex after vertex, all its open candidates at a time."""
    spark = cand.sparkSession
    _, links, _ = pattern_tables(spark, patterns)
    marks = cut(cand.withColumn("mark", F.lit(OPEN)), "marks")
    values: dict[int, int] = {}
    seeds, fails, turn = dict.fromkeys(patterns, 0), dict.fromkeys(patterns, 0), dict.fromkeys(patterns, 0)
    homes = [(i, u, w) for i, p in patterns.items() for o in (orbits(p) if bounded and use_orbits else [[u] for u in range(p.n)]) for u in o for w in o]
    home = spark.createDataFrame(homes, "pid int, u int, w int")
    salt = 0
    while True:
        rows = marks.groupBy("pid", "u").agg(F.count(F.lit(1)).alias("n"), F.sum("mark").alias("c")).collect()  # a row a pattern vertex
        live, sure = {(r["pid"], r["u"]): r["n"] for r in rows}, {(r["pid"], r["u"]): r["c"] for r in rows}
        starts, limits = {}, []
        for i, p in patterns.items():
            if i in values:
                continue
            n, c = [live.get((i, u), 0) for u in range(p.n)], [sure.get((i, u), 0) for u in range(p.n)]
            while not bounded and turn[i] < p.n and n[turn[i]] == c[turn[i]] > bars[i]:
                turn[i] += 1
            if min(n) <= bars[i]:
                values[i] = bars[i]
            elif min(n) == min(c) if bounded else turn[i] == p.n:
                values[i] = max(min(c), bars[i])
            else:
                unfinished = [u for u in range(p.n) if c[u] < n[u]]
                failing = seeds[i] and fails[i] / seeds[i] > fail_ratio_cut
                u = min(unfinished, key=lambda u: (n[u], c[u], u) if failing else (c[u], n[u], u)) if bounded else turn[i]
                starts[i] = u
                limit = max(least_seeds, min(n) - c[u]) if bounded else n[u]
                limits.append((i, u, min(1.0, 1.5 * limit / (n[u] - c[u])) if limit < n[u] - c[u] else 1.0))
        if not starts:
            return values, seeds, marks
        salt += 1
        share = spark.createDataFrame(limits, "pid int, u int, share double")
        dealt = F.pmod(F.xxhash64("v", F.lit(salt)), F.lit(1 << 20)) < F.col("share") * (1 << 20)
        tried = cut(marks.where(F.col("mark") == OPEN).join(F.broadcast(share), ["pid", "u"]).where(dealt).select("pid", F.col("v").alias("seed")), "seeds")
        asked, won, lost, width = tried, None, None, beam
        while True:
            found, aside = find_witnesses(g, patterns, starts, marks, asked, width)
            found = cut(found, "witnesses")
            won = found if won is None else won.unionByName(found)
            rest = asked.join(found, ["pid", "seed"], "left_anti")
            again = None if aside is None else cut(rest.join(aside.distinct(), ["pid", "seed"], "left_semi"), "again")
            miss = rest if again is None else rest.join(again, ["pid", "seed"], "left_anti")
            lost = miss if lost is None else lost.unionByName(miss)
            if again is None or again.isEmpty():
                break
            asked, width = again, None if width >= 64 * beam else 8 * width
        lost = cut(lost, "misses")
        for r in tried.groupBy("pid").agg(F.count(F.lit(1)).alias("n")).collect():  # a row a pattern
            seeds[r["pid"]] += r["n"]
        missed = {r["pid"]: r["n"] for r in lost.groupBy("pid").agg(F.count(F.lit(1)).alias("n")).collect()}
        for i, n in missed.items():
            fails[i] += n
        images = won.select("pid", F.posexplode("emb").alias("u", "v")).where("v is not null").distinct()
        images = images.join(F.broadcast(home), ["pid", "u"]).select("pid", F.col("w").alias("u"), "v").distinct()
        at = spark.createDataFrame(list(starts.items()), "pid int, u int")
        dead = lost.join(F.broadcast(at), "pid").join(F.broadcast(home), ["pid", "u"]).select("pid", F.col("w").alias("u"), F.col("seed").alias("v"))
        after = marks.join(images.withColumn("hit", F.lit(CONFIRMED)), ["pid", "u", "v"], "left").select("pid", "u", "v", F.greatest("mark", F.coalesce("hit", F.lit(OPEN))).alias("mark"))
        if missed and bounded:
            left, _ = cascade(g, marks.select("pid", "u", "v"), links, dead=dead, bars={i: n for i, n in bars.items() if i not in values})
            after = after.join(left, ["pid", "u", "v"], "left_semi")
        elif missed:
            after = after.join(dead, ["pid", "u", "v"], "left_anti")
        before, marks = marks, cut(after, "marks")
        drop(before, tried)


def list_sizes(cand: DataFrame, nodes: DataFrame) -> DataFrame:
    """(pid, u, n), zeros included."""
    return nodes.select("pid", "u").join(cand.groupBy("pid", "u").agg(F.count(F.lit(1)).alias("n")), ["pid", "u"], "left").select("pid", "u", F.coalesce("n", F.lit(0)).alias("n"))


def ceilings(cand: DataFrame, nodes: DataFrame) -> DataFrame:
    """(pid, ceiling): length of the shortest list."""
    return list_sizes(cand, nodes).groupBy("pid").agg(F.min("n").alias("ceiling"))


def dag_sweep(g: LabeledGraph, cand: DataFrame, patterns: dict[int, Pattern], spark: SparkSession, passes: int = 3) -> DataFrame:
    """The other filter: pattern edges ordered by vertex number, whole lists swept along them and back again, checking
    only that each earlier (later) neighbour has some candidate next to a vertex. It never keeps less than the cascade."""
    live = cut(cand, "live")
    most = max(p.n for p in patterns.values())
    _, links, _ = pattern_tables(spark, patterns)
    for turn in range(passes):
        down = turn % 2 == 0
        for u in range(most) if down else range(most - 1, -1, -1):
            side = links.where((F.col("u") == u) & (F.col("un") < u if down else F.col("un") > u))
            if side.isEmpty():
                continue
            here = live.where(F.col("u") == u)
            needed = side.groupBy("pid").agg(F.count(F.lit(1)).alias("need"))
            good = neighbours(g, here, live, side).groupBy("pid", "u", "v").agg(F.count_distinct("un").alias("c"))
            bad = here.join(F.broadcast(needed), "pid").join(good, ["pid", "u", "v"], "left").where("c IS NULL OR c < need").select("pid", "u", "v")
            live = cut(live.join(bad, ["pid", "u", "v"], "left_anti"))
    return live
