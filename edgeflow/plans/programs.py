"""The vertex programs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..schema import Graph
from .program import VertexProgram

SCALE = 10**12


def wcc() -> VertexProgram:
    """component: the smallest vid that edges (in both directions) reach."""
    c, u = F.col("component"), F.col("u_label")
    return VertexProgram("wcc", {"component": F.col("vid")}, F.lit(True), {"label": c}, {"u_label": F.min("label")}, {"component": F.least(c, u)}, u < c, monotone=True)


def wcc_filtered() -> VertexProgram:
    """The same, with updates that cannot lower their target's label left out before they are sent: no label exceeds its vertex's vid."""
    c, u = F.col("component"), F.col("u_label")
    return VertexProgram("wcc_filtered", {"component": F.col("vid")}, F.lit(True), {"label": c}, {"u_label": F.min("label")}, {"component": F.least(c, u)}, u < c, keep_update=F.col("label") < F.col("dst"), monotone=True)


def median_label(rounds: int) -> VertexProgram:
    """label: the lower median of the neighbours' labels, from the vid on; a gather that needs all updates of a vertex at once."""

    def middle(frame) -> dict:
        held = sorted(frame["label"])
        return {"u_label": int(held[(len(held) - 1) // 2])}

    return VertexProgram("median_label", {"label": F.col("vid")}, F.lit(True), {"label": F.col("label")}, {}, {"label": F.coalesce(F.col("u_label"), F.col("label"))}, F.lit(True), gather_udf=(middle, "u_label long"), max_steps=rounds)


def bfs(sources: list[int], k: int | None = None) -> VertexProgram:
    """depth (null: not reached) and parent (the smallest possible; null for sources); at most k levels."""
    start, u = F.col("vid").isin(sources), F.col("u_best")
    depth = F.when(start, F.lit(0))
    fresh = F.col("depth").isNull() & u.isNotNull()
    far = F.lit(True) if k is None else F.col("new_depth") < k
    return VertexProgram(
        "bfs", {"depth": depth, "parent": F.lit(None).cast("long")}, start & F.lit(k is None or k > 0),
        {"depth": (F.col("depth") + 1), "parent": F.col("src")}, {"u_best": F.min(F.struct("depth", "parent"))},
        {"depth": F.when(fresh, u["depth"]).otherwise(F.col("depth")), "parent": F.when(fresh, u["parent"]).otherwise(F.col("parent"))},
        fresh & far, monotone=True,
    )


def sssp(source: int) -> VertexProgram:
    """dist (null: not reached) and parent along the smallest sum of weights, which must not be negative."""
    start, u, d = F.col("vid") == source, F.col("u_best"), F.col("dist")
    better = u.isNotNull() & (d.isNull() | (u["dist"] < d))
    return VertexProgram(
        "sssp", {"dist": F.when(start, F.lit(0.0)), "parent": F.lit(None).cast("long")}, start,
        {"dist": d + F.col("weight"), "parent": F.col("src")}, {"u_best": F.min(F.struct("dist", "parent"))},
        {"dist": F.when(better, u["dist"]).otherwise(d), "parent": F.when(better, u["parent"]).otherwise(F.col("parent"))}, better, monotone=True,
    )


def pagerank(rounds: int | None, vertices: int, damping_percent: int = 85, fixed: bool = True) -> VertexProgram:
    """rank after `rounds` (None: as many as an engine's `eps` asks for); mass of vertices without out-edges is dropped.

    `delta` is what a vertex's rank has changed by, in parts of the whole mass; engines stop where its sum falls below eps.

    Fixed: integers of scale 10^12 with truncating divisions, the same in every order of adding. Otherwise doubles.
    """
    n, r, u = max(1, vertices), F.col("rank"), F.coalesce(F.col("u_sum"), F.lit(0))
    if fixed:
        start, base = SCALE // n, (100 - damping_percent) * SCALE // n // 100
        new = F.lit(base).cast("long") + F.expr(f"({damping_percent} * coalesce(u_sum, 0L)) div 100")
        share = F.expr("rank div deg")
        return VertexProgram("pagerank_fixed", {"rank": F.lit(start).cast("long")}, F.lit(True), {"share": share}, {"u_sum": F.sum("share")}, {"rank": new}, F.lit(True), max_steps=rounds, delta=F.abs(F.col("new_rank") - F.col("rank")) / SCALE if rounds is None else None)
    new = F.lit((100 - damping_percent) / 100 / n) + damping_percent / 100 * u
    return VertexProgram("pagerank", {"rank": F.lit(1.0 / n)}, F.lit(True), {"share": r / F.col("deg")}, {"u_sum": F.sum("share")}, {"rank": new}, F.lit(True), max_steps=rounds, delta=F.abs(F.col("new_rank") - F.col("rank")) if rounds is None else None, adds=True)


def degree_counts() -> VertexProgram:
    return VertexProgram("degrees", {"indeg": F.lit(0).cast("long")}, F.lit(True), {"one": F.lit(1)}, {"u_in": F.count("*")}, {"indeg": F.coalesce(F.col("u_in"), F.lit(0)).cast("long")}, F.lit(False), max_steps=1, output={"indeg": F.col("indeg"), "outdeg": F.col("deg")})


def _majority(updates: DataFrame) -> DataFrame:
    counted = updates.groupBy("dst", "label").agg(F.count("*").alias("c"))
    return counted.groupBy(F.col("dst").alias("vid")).agg(F.min(F.struct((-F.col("c")).alias("c"), "label"))["label"].alias("u_label"))


def label_propagation(rounds: int) -> VertexProgram:
    """label: that of most neighbours, ties to the smaller one, from the vid on; all vertices in every round."""
    return VertexProgram("label_propagation", {"label": F.col("vid")}, F.lit(True), {"label": F.col("label")}, {}, {"label": F.coalesce(F.col("u_label"), F.col("label"))}, F.lit(True), aggregate=_majority, max_steps=rounds)


def landmarks(ids: list[int]) -> VertexProgram:
    """d_0, d_1 ...: hops from each landmark (null: not reached)."""
    init, scatter, combine, gather, less = {}, {}, {}, {}, F.lit(False)
    for i, v in enumerate(ids):
        d, u = F.col(f"d_{i}"), F.col(f"u_{i}")
        init[f"d_{i}"] = F.when(F.col("vid") == v, F.lit(0))
        scatter[f"p_{i}"] = d + 1
        combine[f"u_{i}"] = F.min(f"p_{i}")
        gather[f"d_{i}"] = F.least(d, u)
        less = less | (u.isNotNull() & (d.isNull() | (u < d)))
    return VertexProgram("landmarks", init, F.col("vid").isin(ids), scatter, combine, gather, less, monotone=True, state_bytes=16 + 4 * len(ids))


def neighbourhood(hops: int, lg: int = 12) -> VertexProgram:
    """size_est: estimated number of vertices within `hops` hops, itself included, by a distinct-count sketch in each state."""
    return VertexProgram(
        "neighbourhood", {"sketch": F.col("own_sketch")}, F.lit(True), {"sketch": F.col("sketch")}, {"u_sketch": F.hll_union_agg("sketch")},
        {"sketch": F.when(F.col("u_sketch").isNull(), F.col("sketch")).otherwise(F.hll_union("sketch", F.col("u_sketch")))}, F.lit(True), max_steps=hops, state_bytes=1 << lg,
        output={"size_est": F.hll_sketch_estimate("sketch")},
    )


def k_core(k: int) -> VertexProgram:
    """in_core: whether the vertex is in the largest subgraph in which all have k neighbours or more (on symmetric edges)."""
    left = F.col("left") - F.coalesce(F.col("u_gone"), F.lit(0))
    falls = F.col("in_core") & (F.col("new_left") < k)
    return VertexProgram(
        "k_core", {"left": F.col("deg"), "in_core": F.col("deg") >= k}, F.col("deg") < k, {"one": F.lit(1)}, {"u_gone": F.count("*")},
        {"left": left, "in_core": F.col("in_core") & (left >= k)}, falls, output={"in_core": F.col("in_core")},
    )


def independent_set() -> VertexProgram:
    """in_set: a maximal independent set; in each round an undecided vertex of the smallest priority among its undecided neighbours enters.

    state: 0 undecided, 1 in the set, 2 next to it. Neighbours hear undecided priorities and the set's members.
    """
    priority = F.pmod(F.col("vid") * 48271 + 11, F.lit(2147483647))
    mine = F.struct(F.pmod(F.col("vid") * 48271 + 11, F.lit(2147483647)).alias("p"), F.col("vid").alias("v"))
    out = F.col("u_in") == 1
    enters = F.col("u_least").isNull() | (mine < F.col("u_least"))
    new = F.when(F.col("state") != 0, F.col("state")).when(F.coalesce(out, F.lit(False)), 2).when(enters, 1).otherwise(0)
    return VertexProgram(
        "independent_set", {"state": F.lit(0)}, F.lit(True), {"state": F.col("state"), "p": F.struct(priority.alias("p"), F.col("vid").alias("v"))},
        {"u_in": F.max(F.when(F.col("state") == 1, 1).otherwise(0)), "u_least": F.min(F.when(F.col("state") == 0, F.col("p")))},
        {"state": new}, (F.col("new_state") == 0) | ((F.col("new_state") == 1) & (F.col("state") == 0)), output={"in_set": F.col("state") == 1},
    )


# Programs beyond one record a vertex, kept as joins.


def triangles(g: Graph, edges: DataFrame | None = None) -> DataFrame:
    """triangles: exact count over distinct undirected edges, each found once at its end of the smallest degree.

    Edges lead from smaller to larger (degree, vid), so no vertex has more than sqrt(2 E) outgoing ones, hubs included.
    """
    e = (g.edges if edges is None else edges).where("src <> dst").select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct()
    deg = e.select(F.explode(F.array("a", "b")).alias("v")).groupBy("v").agg(F.count("*").alias("d"))
    with_deg = e.join(deg.toDF("a", "da"), "a").join(deg.toDF("b", "db"), "b")
    up = F.struct("da", "a") < F.struct("db", "b")
    e = with_deg.select(F.when(up, F.col("a")).otherwise(F.col("b")).alias("a"), F.when(up, F.struct("db", "b")).otherwise(F.struct(F.col("da").alias("db"), F.col("a").alias("b"))).alias("to"))
    wedge = e.alias("x").join(e.alias("y"), F.expr("x.a = y.a and x.to < y.to")).select(F.col("x.to.b").alias("a"), F.col("y.to.b").alias("b"))
    return wedge.join(e.select("a", F.col("to.b").alias("b")), ["a", "b"], "left_semi").agg(F.count("*").alias("triangles"))


def triangles_sampled(g: Graph, percent: int) -> DataFrame:
    """estimate: triangles among the sampled edges, scaled by 1 / p^3; stderr: that of the estimate if edges were drawn
    apart and no two triangles shared one."""
    from ..operators.graphs import sample_edges

    found = triangles(g, sample_edges(g, percent).edges)
    p3 = (percent / 100) ** 3
    return found.select((F.col("triangles") * 1e6 / percent**3).alias("estimate"), F.col("triangles").alias("sampled"), F.round(F.sqrt(F.col("triangles") * (1 - p3)) / p3, 6).alias("stderr"))


def all_pairs(g: Graph, most: int | None = None) -> DataFrame:
    """source, vid, depth: hops between all pairs, of which one reaches the other, level by level. State in proportion to all
    vertices doesn't fit the model of the programs, so these are relational steps, whose rows are the pairs. `most`: a caller's own bound."""
    from .lineage import cut, free

    if most is not None and g.vertices().count() > most:
        raise ValueError(f"a graph of more than {most} vertices; use landmarks")
    edges = cut(g.edges.select("src", "dst").distinct())
    found = cut(g.vertices().select(F.col("vid").alias("source"), "vid", F.lit(0).alias("depth")))
    front, step = found, 0
    while not front.isEmpty():
        step += 1
        met = front.join(edges, front["vid"] == edges["src"]).select("source", F.col("dst").alias("vid")).distinct()
        front = cut(met.join(found.select("source", "vid"), ["source", "vid"], "left_anti").select("source", "vid", F.lit(step).alias("depth")))
        old, found = found, cut(found.unionByName(front))
        if step > 1:
            free(old)
    return found


def eccentricities(run, ids: list[int]) -> DataFrame:
    """source, ecc, reached: exact distances from each source to the last level, all sources in one run of `run(program)`."""
    state = run(landmarks(ids)).state
    pairs = state.select(F.explode(F.array(*[F.struct(F.lit(v).cast("long").alias("source"), F.col(f"d_{i}").alias("depth")) for i, v in enumerate(ids)])).alias("p")).select("p.*")
    return pairs.where("depth is not null").groupBy("source").agg(F.max("depth").alias("ecc"), F.count("*").alias("reached"))


def double_sweep(run, start: int) -> list[tuple[int, int, int]]:
    """(source, farthest, ecc): of `start`, and of the farthest vertex from it (the smallest of several), whose distance bounds the diameter from below."""
    rows, source = [], start
    for _ in range(2):
        far = run(bfs([source])).state.where("depth is not null").agg(F.max(F.struct("depth", (-F.col("vid")).alias("v"))).alias("m")).first()["m"]
        far = (source, source, 0) if far is None else (source, -far["v"], far["depth"])
        rows.append(far)
        source = far[1]
    return rows


def triangles_minhash(g: Graph, k: int = 64) -> DataFrame:
    """estimate: sum over edges of the neighbourhoods' estimated intersection, over 3, from k minima of hashes each."""
    both = g.edges.where("src <> dst").select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct()
    near = both.select(F.col("a").alias("v"), F.col("b").alias("n")).union(both.select("b", "a"))
    sig = near.groupBy("v").agg(F.count("*").alias("d"), F.array(*[F.min(F.xxhash64("n", F.lit(i))) for i in range(k)]).alias("sig"))
    met = both.join(sig.toDF("a", "da", "sa"), "a").join(sig.toDF("b", "db", "sb"), "b")
    j = F.aggregate(F.zip_with("sa", "sb", lambda x, y: (x == y).cast("int")), F.lit(0), lambda t, x: t + x) / k
    # the share of equal minima varies as j (1 - j) / k, and what is common follows it by (da + db) / (1 + j)^2
    own = met.select((j / (1 + j) * (F.col("da") + F.col("db"))).alias("common"), (j * (1 - j) / k * F.pow((F.col("da") + F.col("db")) / F.pow(1 + j, F.lit(2)), F.lit(2))).alias("var"))
    return own.agg((F.coalesce(F.sum("common"), F.lit(0.0)) / 3).alias("estimate"), (F.sqrt(F.coalesce(F.sum("var"), F.lit(0.0))) / 3).alias("stderr"))


def distance_bounds(state: DataFrame, count: int, pairs: DataFrame) -> DataFrame:
    """(a, b, lower, upper) for pairs (a, b) from landmark distances, by the triangle inequality; null without a common landmark."""
    a = state.select(F.col("vid").alias("a"), *[F.col(f"d_{i}").alias(f"a_{i}") for i in range(count)])
    b = state.select(F.col("vid").alias("b"), *[F.col(f"d_{i}").alias(f"b_{i}") for i in range(count)])
    met = pairs.join(a, "a").join(b, "b")
    lows: list[Column] = [F.abs(F.col(f"a_{i}") - F.col(f"b_{i}")) for i in range(count)]
    highs: list[Column] = [F.col(f"a_{i}") + F.col(f"b_{i}") for i in range(count)]
    two = lambda f, cols: f(*cols) if len(cols) > 1 else cols[0]
    return met.select("a", "b", two(F.greatest, lows).alias("lower"), two(F.least, highs).alias("upper"))
