"""Programs, engines, policies, cost model and plans against worked examples and known profiles."""

import random
import warnings

import pytest
from pyspark.sql import functions as F

from edgeflow import queries, sqlapi
from edgeflow.operators import graphs as ops
from edgeflow.plans import cost, engines, layout, lineage, loop, metrics, partition, policy, prefetch, programs
from edgeflow.plans.engines import edge_scan, lookahead, sorted_shard
from edgeflow.plans.jump import wcc_jump
from edgeflow.plans.program import StateTooLarge, VertexProgram
from edgeflow.schema import Graph, SchemaError
from edgeflow.sources import readers, synth, tables

warnings.filterwarnings("ignore", category=UserWarning)
#: (vertices, edges, components, supersteps, scanned, useful) of symmetrised graphs at the smallest size.
PROFILES = {
    "order_part": (1673, 6000, 1, 6, 72000, 44479),
    "part_supplier": (210, 1905, 1, 4, 15240, 9337),
    "customer_order": (1650, 1500, 150, 3, 9000, 5772),
    "thin": (1752, 1624, 128, 15, 48720, 7708),
    "turns": (87, 67, 20, 8, 1072, 449),
    "geography": (190, 185, 5, 5, 1850, 1004),
}


def of(spark, pairs, **options):
    return Graph.of(spark.createDataFrame([(a * 16, b * 16) for a, b in pairs], "src long, dst long"), **options)


def labels(result):
    return sorted((r["vid"] // 16, r["component"] // 16) for r in result.state.collect())


@pytest.fixture(scope="module")
def example(spark):
    return ops.symmetrize(of(spark, [(1, 2), (2, 3), (3, 4), (5, 6)]))


@pytest.mark.parametrize("engine,reads", [("two_phase", 18), ("lookahead", 18), ("edge_scan", 32), ("adaptive", 23), ("sorted_shard", 32)])
def test_worked_example(example, engine, reads):
    options = ({"policy": policy.Fixed(0.4)} if engine == "adaptive" else {}) | ({"block_edges": 1} if engine in ("two_phase", "lookahead", "adaptive") else {})
    out = engines.run(example, programs.wcc(), engine, K=2, **options)
    assert labels(out) == [(1, 1), (2, 1), (3, 1), (4, 1), (5, 5), (6, 5)]
    got = out.metrics.agg(F.sum("edges_scanned"), F.sum("edges_useful"), F.max("step")).first()
    assert tuple(got) == (reads, 18, 4)
    per = {(r["step"], r["pid"]): (r["edges_useful"], r["active_in"]) for r in out.metrics.collect()}
    assert [per[s, p][0] for s in (1, 2, 3, 4) for p in (0, 1)] == [4, 4, 4, 2, 1, 2, 1, 0]


def test_worked_pagerank_and_bfs(example):
    out = {r["vid"] // 16: r["rank"] for r in engines.run(example, programs.pagerank(1, 6)).state.collect()}
    assert [out[i] for i in range(1, 7)] == [95833333333, 237499999999, 237499999999, 95833333333, 166666666666, 166666666666]
    found = {r["vid"] // 16: (r["depth"], r["parent"]) for r in engines.run(example, programs.bfs([16]), "lookahead").state.collect()}
    assert found == {1: (0, None), 2: (1, 16), 3: (2, 32), 4: (3, 48), 5: (None, None), 6: (None, None)}


@pytest.mark.parametrize("name", PROFILES)
def test_profiles(spark, small, name):
    g = tables.from_tables(spark, small, name)
    v, e, components, steps, scanned, useful = PROFILES[name]
    assert (g.vertices().count(), g.edges.count()) == (v, e)
    out = edge_scan.run(ops.symmetrize(g), programs.wcc())
    m = metrics.wasted_share(out.metrics).first()
    assert (out.state.select("component").distinct().count(), out.info["supersteps"], m["edges_scanned"], m["edges_useful"]) == (components, steps, scanned, useful)
    first = out.metrics.where("step = 1").agg(F.sum("edges_scanned"), F.sum("edges_useful")).first()
    assert first[0] == first[1]


def test_adaptive_reads(spark, small):
    g = ops.symmetrize(tables.from_tables(spark, small, "thin"))
    for theta, reads in ((0.501, 10897), (0.782, 13794)):
        out = engines.run(g, programs.wcc(), "adaptive", K=8, policy=policy.Fixed(theta), block_edges=64)
        got = out.metrics.agg(F.sum("edges_scanned"), F.sum(F.when(F.col("mode") == "scan", F.col("edges_scanned")).otherwise(F.col("edges_useful")))).first()
        assert got[1] == reads <= got[0] < 0.75 * 48720
        modes = out.info["modes"]
        assert all(b[p] == "index" for a, b in zip(modes, modes[1:]) for p in a if a[p] == "index")  # never back


@pytest.mark.parametrize("program", ["wcc", "pagerank", "bfs", "sssp"])
def test_engines_agree(spark, small, program):
    g = ops.symmetrize(tables.from_tables(spark, small, "part_supplier_quantity"))
    n = g.vertices().count()
    make = {"wcc": programs.wcc, "pagerank": lambda: programs.pagerank(3, n), "bfs": lambda: programs.bfs([4]), "sssp": lambda: programs.sssp(4)}[program]
    states = [sorted(map(str, (tuple(r) for r in engines.run(g, make(), e).state.drop("parent").collect()))) for e in engines.ENGINES]
    assert all(s == states[0] for s in states)


def test_order_and_partitions_do_not_matter(spark):
    rng = random.Random(1)
    pairs = [(rng.randrange(40), rng.randrange(40)) for _ in range(45)]
    seen = set()
    for seed, K in ((1, 1), (2, 2), (3, 8), (4, 13)):
        random.Random(seed).shuffle(pairs)
        out = edge_scan.run(ops.symmetrize(of(spark, pairs)), programs.wcc(), K=K)
        m = metrics.wasted_share(out.metrics).first()
        seen.add((tuple(labels(out)), m["edges_scanned"], m["edges_useful"]))
    assert len(seen) == 1


def test_grid_steps_and_combiner(spark):
    g = ops.symmetrize(synth.grid(spark, 6))
    out = edge_scan.run(g, programs.wcc())
    assert out.info["supersteps"] == 11  # the diameter and the last step without change
    assert labels(edge_scan.run(g, programs.wcc(), combine="none")) == labels(out) == labels(lookahead.run(g, programs.wcc(), fold="local")) == labels(wcc_jump(g))


def test_odd_graphs(spark):
    empty = Graph.of(spark.createDataFrame([], "src long, dst long"))
    assert edge_scan.run(empty, programs.wcc()).state.count() == 0 and edge_scan.run(empty, programs.wcc()).info["supersteps"] == 0
    assert wcc_jump(empty).state.count() == 0
    odd = Graph.of(spark.createDataFrame([(16, 16), (16, 32), (16, 32), (-48, 2**60), (None, 16)], "src long, dst long"), spark.createDataFrame([(800,)], "vid long"))
    got = {r["vid"]: r["component"] for r in edge_scan.run(ops.symmetrize(odd), programs.wcc()).state.collect()}
    assert got == {16: 16, 32: 16, -48: -48, 2**60: -48, 800: 800}
    star = ops.symmetrize(synth.star(spark, 200))
    assert edge_scan.run(star, programs.wcc()).info["supersteps"] == 2
    assert labels(edge_scan.run(ops.symmetrize(synth.barbell(spark, 5)), programs.wcc())) == [(i, 0) for i in range(10)]


def test_pagerank_is_never_indexed(example):
    out = engines.run(example, programs.pagerank(4, 6), "adaptive", policy=policy.Fixed(0.01))
    assert {r["mode"] for r in out.metrics.collect()} == {"scan"}


def test_policies():
    trace = [(s, 0, 100, u) for s, u in enumerate((100, 60, 10, 5, 5, 5, 5, 5, 1, 1), 1)]
    reads = {n: policy.replay(trace, p)["reads"] for n, p in (("scan", policy.AlwaysScan()), ("index", policy.AlwaysIndex()), ("fixed", policy.Fixed(0.5)), ("ski", policy.SkiRental()), ("disk", policy.Media("disk")))}
    assert reads["scan"] == reads["disk"] == 1000 and reads["index"] == 197 and reads["index"] < reads["fixed"] < reads["ski"] < 1000
    step, best = policy.hindsight(trace)[0]
    ski = policy.replay(trace, policy.SkiRental())["switched"][0]
    paid = sum(e for s, _, e, _ in trace if s <= ski) + 400 + 2 * sum(u for s, _, _, u in trace if s > ski)
    assert step == 2 and best <= paid <= 2 * best
    revisable = policy.Fixed(0.5)
    modes = revisable.decide([loop.Counters(0, 9, 90, 100)], {0: "index"}, sticky=False)
    assert modes == {0: "scan"} and revisable.decide([loop.Counters(0, 9, 90, 100)], {0: "index"}) == {0: "index"}


def test_cost_numbers():
    assert cost.random_bandwidth("ssd", 1) == 22.64 and abs(cost.random_bandwidth("ssd", 32) - 177) < 1e-9 and cost.random_bandwidth("ssd", 64) == cost.random_bandwidth("ssd", 32)
    assert [round(cost.break_even(m, q), 4) for m, q in (("ram", 1), ("ssd", 1), ("ssd", 32), ("disk", 1))] == [0.2177, 0.0638, 0.4986, 0.0035]
    assert cost.pick_medium(10, {"ram": 5, "ssd": 20}) == "ssd" and cost.pick_medium(10, {"ram": 5}) is None
    assert partition.choose_partitions(10**9, 24, 2 << 30) == 12 and sorted_shard.choose_shards(10**6, 32, 1 << 20) == 31
    assert lookahead.advise("disk") and lookahead.advise("ssd") is None


def test_generator_sums(spark):
    got = synth.scale_free(spark, 10).edges.select((F.col("src") / 16).cast("long").alias("s"), (F.col("dst") / 16).cast("long").alias("d")).agg(F.count("*"), F.count_distinct("s"), F.sum("s"), F.sum("d"), F.sum(F.col("s") * F.col("d"))).first()
    assert tuple(got) == (16384, 799, 4038282, 4009110, 942418734)


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_edge_scan_never_sorts_or_moves_edges(spark, example):
    edges = edge_scan.laid_out(example, 4)
    edges.edges.count()
    state = loop.cut(loop.initial_state(example, programs.wcc(), 4, "modulo"))
    plan = plan_of(edge_scan.scan(edges, state, programs.wcc()))
    edges.done()
    assert "ShuffledHashJoin" in plan and "Sort " not in plan and "Python" not in plan
    assert "ensure" not in plan.lower().split("inmemorytablescan")[0]


def test_layout_prunes(spark, small, tmp_path):
    g = tables.from_tables(spark, small, "order_part")
    laid, index = layout.build_csr(g, str(tmp_path), 4, 1 << 14)
    plan = plan_of(laid.where("pid = 2 and src between 100 and 900"))
    assert "PartitionFilters: [isnotnull(pid" in plan and "GreaterThanOrEqual(src,100)" in plan
    assert index.agg(F.sum("degree")).first()[0] == g.edges.count() and laid.count() == g.edges.count()
    stream = partition.write_stream_layout(g, f"{tmp_path}/stream", 4)
    own = layout.index_partition(stream, f"{tmp_path}/index2", 2)
    assert own.count() == laid.where("pid = 2").count()
    assert layout.write_shards(g, f"{tmp_path}/shards", layout.intervals(g, 3)).count() == g.edges.count()
    packed = layout.pack_adjacency(g, 3)
    assert packed.agg(F.sum("degree")).first()[0] == g.edges.count() and packed.where("part > 0").count() > 0


def test_windows(spark):
    queue = prefetch.enqueue(spark.createDataFrame([(i * 16,) for i in (5, 1, 4, 2, 3)], "vid long"))
    assert [tuple(r) for r in queue.orderBy("seq").collect()] == [(i, i * 16) for i in range(1, 6)]
    index = spark.createDataFrame([(i * 16, 0, (i - 1) * 100, 100) for i in range(1, 6)], "src long, pid int, start long, degree long")
    asked = prefetch.request_stream(queue, index, block_bytes=4096, edge_bytes=16)
    assert asked.count() == 6  # 1600 bytes each: blocks 0, 0, 0-1, 1, 1
    assert prefetch.windows(asked, 2).count() == 4 and prefetch.windows(asked, 2, dedupe=False).count() == 6
    assert prefetch.windows(asked, 5, cache_pages=1, dedupe=True).select("window", "part").distinct().count() == 2
    made = []

    def read(blocks):
        made.append(blocks)
        return spark.createDataFrame([(b * 16, 0) for b in blocks], "src long, dst long")

    got = []
    for part, edges in prefetch.ahead(read, [1, 2, 3, 4, 5], 2):
        assert len(made) == min(3, len(got) + 2)  # the next window is being read already
        got.append((part, edges.count(), edges.is_cached))
    assert got == [([1, 2], 2, True), ([3, 4], 2, True), ([5], 1, True)]
    assert [p for p, _ in prefetch.ahead(read, [1, 2], None)] == [[1, 2]] and not list(prefetch.ahead(read, [], 3))


def test_range_partitions_differ_by_one(spark, small):
    sizes = [r["vertices"] for r in partition.balance(tables.from_tables(spark, small, "thin").vertices(), 7, "range").collect()]
    assert len(sizes) == 7 and max(sizes) - min(sizes) <= 1


def test_approximations(spark, small):
    g = ops.symmetrize(tables.from_tables(spark, small, "geography"))
    est = {r["vid"]: r["size_est"] for r in engines.run(g, programs.neighbourhood(2)).state.collect()}
    near = {}
    pairs = [(r["src"], r["dst"]) for r in g.edges.collect()]
    for a, b in pairs:
        near.setdefault(a, {a}).add(b)
    exact = {v: len(set().union(*(near[u] for u in near[v]))) for v in near}
    assert all(abs(est[v] - n) <= max(1, 0.05 * n) for v, n in exact.items())
    clique = synth.clique(spark, 24)
    assert programs.triangles(clique).first()[0] == 2024
    assert abs(programs.triangles_minhash(clique).first()[0] - 2024) < 400
    state = engines.run(ops.symmetrize(synth.path(spark, 12)), programs.landmarks([0, 80])).state
    bound = programs.distance_bounds(state, 2, spark.createDataFrame([(16, 160)], "a long, b long")).first()
    assert bound["lower"] <= 9 <= bound["upper"]


def test_sets(spark):
    g = ops.symmetrize(of(spark, [(1, 2), (2, 3), (3, 1), (3, 4), (4, 5), (6, 7), (8, 9), (9, 10)]))
    core = {r["vid"] // 16 for r in engines.run(g, programs.k_core(2)).state.where("in_core").collect()}
    assert core == {1, 2, 3}
    inside = {r["vid"] // 16 for r in engines.run(g, programs.independent_set()).state.where("in_set").collect()}
    edges = {(r["src"] // 16, r["dst"] // 16) for r in g.edges.collect()}
    assert not any(a in inside and b in inside for a, b in edges)
    assert all(v in inside or any(a == v and b in inside for a, b in edges) for v in range(1, 11))


def test_readers_and_errors(spark, tmp_path):
    (tmp_path / "edges.tsv").write_text("# comment\n1\t2\n2\t3\n")
    assert readers.read_edges(spark, f"{tmp_path}/edges.tsv", "tsv").edges.count() == 2
    df = spark.createDataFrame([(1, 2, 0.5), (None, 3, 1.0)], "a long, b long, w double")
    for fmt in ("parquet", "orc", "json"):
        df.write.format(fmt).save(f"{tmp_path}/{fmt}")
        got = readers.read_edges(spark, f"{tmp_path}/{fmt}", fmt, src="a", dst="b", weight="w").edges.collect()
        assert [tuple(r) for r in got] == [(1, 2, 0.5)]
    with pytest.raises(SchemaError):
        Graph.of(df)
    with pytest.raises(ValueError):
        readers.read_edges(spark, "x", "xml")
    with pytest.raises(Exception, match="null src"):
        Graph.of(df.toDF("src", "dst", "weight"), on_null="error").edges.collect()
    wide = VertexProgram("all_pairs", {"d": F.lit(0)}, F.lit(True), {}, {}, {}, F.lit(True), state_bytes=1 << 40)
    with pytest.raises(StateTooLarge):
        wide.check_state_size(1000)


def test_sql_surface(spark, small):
    g = tables.from_tables(spark, small, "geography")
    assert {r["hop"] for r in sqlapi.khop(g, 0, 2).collect()} == {0, 1, 2}


def test_growth_to_the_last_level(spark):
    """More than eight levels: distances of a cut against a breadth-first search over dictionaries."""
    d = "/root/testdata/sf0.01"
    lines = spark.read.parquet(f"{d}/lineitem.parquet").join(spark.read.parquet(f"{d}/orders.parquet"), F.expr("l_orderkey = o_orderkey")).where("year(o_orderdate) <= 1995")
    near = {}
    for order, part in lines.select("l_orderkey", "l_partkey").collect():
        near.setdefault(order * 16 + 5, []).append(part * 16 + 4)
        near.setdefault(part * 16 + 4, []).append(order * 16 + 5)
    sources, expected = [v for v in (4, 20, 21) if v in near], {}
    for source in sources:
        depth, queue = {source: 0}, [source]
        for v in queue:
            for w in near[v]:
                if w not in depth:
                    depth[w] = depth[v] + 1
                    queue.append(w)
        expected[source] = (max(depth.values()), len(depth))
    got = queries.cut_distances(spark, d, 1995, [4, 20, 21]).groupBy("source").agg(F.max("depth"), F.count("*")).collect()
    assert {r[0]: tuple(r)[1:] for r in got} == expected and max(e for e, _ in expected.values()) > 8


def test_growth_by_what_is_reached(spark, tmp_path):
    """Copies that no source reaches don't cost anything, and lines of later years don't count in earlier cuts."""
    year = {1: 1995, 2: 1998, 3: 2001, 4: 2003, 11: 1995, 12: 1995}  # orders 11 and 12 are a component of their own
    spark.createDataFrame([(o, f"{y}-06-01") for o, y in year.items()], "o_orderkey long, o_orderdate string").selectExpr("o_orderkey", "cast(o_orderdate as date) as o_orderdate").write.parquet(f"{tmp_path}/orders.parquet")
    lines = [(1, 0), (1, 1), (2, 1), (2, 5), (3, 5), (3, 6), (4, 6), (4, 7), (11, 90), (11, 91), (12, 91)]
    spark.createDataFrame(lines, "l_orderkey long, l_partkey long").write.parquet(f"{tmp_path}/lineitem.parquet")
    dated = queries.dated_lines(spark, str(tmp_path))
    kept = queries.reached_lines(spark, dated.where("year <= 2001"), [4])
    assert sorted(tuple(r) for r in kept.collect()) == [(o, p, year[o]) for o, p in lines if o < 4]
    got = {(r["year"], r["source"]): (r["ecc"], r["reached"], r["diameter"]) for r in queries.growth_diameter_whole(spark, str(tmp_path)).collect()}
    assert {y: got[y, 4] for y in (1995, 1997, 1998, 2000, 2001)} == {1995: (2, 3, 2), 1997: (2, 3, 2), 1998: (4, 5, 4), 2000: (4, 5, 4), 2001: (6, 7, 6)}
    assert got[2001, 20] == (4, 7, 6) and got[1995, 36] == (0, 1, 2)  # part 1 lies between; part 2 has no line


def test_reached(spark, monkeypatch):
    monkeypatch.setattr(ops, "APART", 3)
    g = of(spark, [(i, i + 1) for i in range(8)] + [(3, 3), (20, 21), (5, 2)])
    assert sorted(r["vid"] for r in ops.reached(g, [32, 77 * 16]).collect()) == [16 * i for i in (*range(2, 9), 77)]


def test_measures_of_the_whole_run(spark, small):
    """Every superstep of WCC counted over dictionaries, to the one that changes nothing."""
    near = {}
    for a, b in tables.from_tables(spark, small, "thin").edges.select("src", "dst").collect():
        near.setdefault(a, []).append(b)
        near.setdefault(b, []).append(a)
    label, active, rows, actives = {v: v for v in near}, set(near), [], []
    part = {v: v // 16 % queries.K for v in near}
    while active:
        new = dict(label)
        actives.append(active)
        for v in active:
            for w in near[v]:
                new[w] = min(new[w], label[v])
        after = {v for v in near if new[v] < label[v]}
        for p in range(queries.K):
            own = [v for v in near if part[v] == p]
            rows.append((len(rows) // queries.K + 1, p, sum(len(near[v]) for v in own), sum(len(near[v]) for v in own if v in active), len(active.intersection(own)), len(after.intersection(own))))
        label, active = new, after
    assert rows[-1][0] == 15
    run = lambda name: queries.QUERIES[f"{name}_whole"](spark, small)
    assert sorted(tuple(r) for r in run("superstep_metrics_edge_scan").collect()) == rows
    scanned, useful = sum(r[2] for r in rows), sum(r[3] for r in rows)
    got = run("wasted_share").first()
    assert (got["edges_scanned"], got["edges_useful"], float(got["wasted"])) == (scanned, useful, round(1 - useful / scanned, 6)) and round(float(got["wasted"]), 3) == 0.842
    per = {r["pid"]: (r["edges_scanned"], r["edges_useful"]) for r in run("wasted_by_partition").collect()}
    assert per == {p: (sum(r[2] for r in rows if r[1] == p), sum(r[3] for r in rows if r[1] == p)) for p in range(queries.K)}
    assert {r["edges_scanned"] for r in run("metrics_rollup").where("step is null").collect()} == {scanned}
    touched, index, block, upto = {}, set(), {}, {}
    for v in sorted(near):
        block[v] = upto.get(part[v], 0) // queries.BLOCK
        upto[part[v]] = upto.get(part[v], 0) + len(near[v])
    sizes = {}
    for v in near:
        sizes[part[v], block[v]] = sizes.get((part[v], block[v]), 0) + len(near[v])
    for step, p, edges, used, *_ in rows:
        wanted = {(p, block[v]) for v in actives[step - 1] if part[v] == p}
        touched[step] = touched.get(step, 0) + (sum(sizes[b] for b in wanted) if p in index else edges)
        if 1 - used / edges > 0.501:
            index.add(p)
    assert {r["step"]: r["touched"] for r in run("adaptive_touched_501").collect()} == touched
    assert all(abs(r["scan_s"] - scanned * 16 / 1e6 / speed) < 1e-6 for r in run("modelled_seconds").collect() for speed in [{"ram": 2605.0, "ssd": 355.0, "disk": 174.0}[r["medium"]]])


def test_no_bound_cuts_a_run(spark, monkeypatch):
    """A chain of more than 1000 supersteps, whose vertices are only counted here, runs to its end; bounds that stop a run show."""
    length = 1500
    left = iter(range(length - 1, -1, -1))
    state = spark.createDataFrame([(0, 0, 1, True)], "vid long, pid int, deg long, active boolean")

    class Chain:
        """State and counters of the loop: one vertex is active until the chain's end."""

        sparkSession = spark

        def groupBy(self, *_):
            return self

        columns = ()

        def agg(self, *by):
            return self if len(by) == 2 else state.groupBy("pid").agg(*by)

        def collect(self):
            a = next(left)
            return [{"pid": 0, "a": int(a > 0), "u": int(a > 0)}]

    program = programs.wcc()
    monkeypatch.setattr(loop, "initial_state", lambda *_: Chain())
    monkeypatch.setattr(loop, "cut", lambda s: s)
    monkeypatch.setattr(VertexProgram, "merged", lambda self, s, _: s)
    monkeypatch.setattr(VertexProgram, "result", lambda self, s: state)
    out = loop.iterate(of(spark, [(1, 2)]), program, lambda *_: (None, {0: "scan"}, {0: 1}), K=1)
    assert out.info["supersteps"] == length - 1 and out.info["finished"]


def test_bounds_show(spark):
    g = ops.symmetrize(synth.path(spark, 6))
    assert not edge_scan.run(g, programs.wcc(), max_steps=2).info["finished"] and edge_scan.run(g, programs.wcc()).info["finished"]
    assert edge_scan.run(g, programs.pagerank(2, 6), max_steps=9).info["finished"]
    for bounded in (lookahead.run_local, wcc_jump):
        with pytest.raises(RuntimeError, match="not final"):
            bounded(g, max_rounds=1)


@pytest.mark.parametrize("engine", ["two_phase", "lookahead", "adaptive"])
def test_only_wanted_blocks_are_read(spark, small, engine):
    """Rows that Spark's scans gave in each superstep are those that the metrics report as read."""
    g = ops.symmetrize(tables.from_tables(spark, small, "thin"))
    options = {"policy": policy.Fixed(0.4)} if engine == "adaptive" else {}
    out = engines.run(g, programs.wcc(), engine, K=4, block_edges=50, measure=True, **options)
    told = [r["n"] for r in out.metrics.groupBy("step").agg(F.sum("edges_scanned").alias("n")).orderBy("step").collect()]
    if engine == "two_phase":  # the scan of the in-edges runs in the superstep's plan, the other in a cut of its own
        assert out.info["rows_read"] == [n for _, n in out.info["gather_rows"]]
    else:
        assert out.info["rows_read"] == told
    assert told[0] == 2 * 1624 and told[-1] < told[0] / 3
    assert labels(out) == labels(wcc_jump(g))


def test_access_modes_differ(spark, small):
    """One request outstanding, eight requesters, look-ahead, and memory are four plans with one result."""
    g = ops.symmetrize(tables.from_tables(spark, small, "geography"))
    blocks = layout.write_blocks(g, f"{lineage.folder(spark, 'test')}", 4, block_edges=20)
    state = loop.cut(loop.with_blocks(loop.initial_state(g, programs.wcc(), 4, "modulo"), blocks.of))
    wanted = sorted(blocks.sizes)
    assert len(wanted) > 8 and sum(blocks.sizes.values()) == g.edges.count()
    plans = [plan_of(lookahead.scatter_blocks(blocks, wanted, state, programs.wcc(), 190, lanes=n, cache_blocks=None)) for n in (1, 8, 32)]
    assert all(f"Coalesce {n}" in p and "PartitionFilters: [block" in p for n, p in zip((1, 8, 32), plans))
    runs = [lookahead.run(g, programs.wcc(), block_edges=20, **o) for o in ({"depth": 1}, {"depth": 1, "threads": 8}, {}, {"cache_pages": 3}, {"edges": "memory"})]
    assert all(labels(r) == labels(runs[0]) for r in runs)
    assert runs[3].info["blocks_read"][0][2] == 3 and runs[4].info["blocks_read"] == [] and {r["mode"] for r in runs[4].metrics.collect()} == {"memory"}


def test_hubs_and_storage(spark, monkeypatch):
    """A source with more edges than a task streams is dealt over several; every way of storing edges gives the same labels."""
    g = ops.symmetrize(Graph.of(synth.star(spark, 300).edges.unionByName(synth.path(spark, 40).edges)))
    want = labels(wcc_jump(g))
    assert all(labels(edge_scan.run(g, programs.wcc(), storage=s)) == want for s in ("memory", "disk", "parquet", "source"))
    monkeypatch.setattr(edge_scan, "TASK_EDGES", 50)
    laid = edge_scan.laid_out(g, 2)
    assert laid.edges.where("src = 0").select("salt").distinct().count() >= 6
    sizes = [r[0] for r in laid.edges.groupBy(F.spark_partition_id()).count().select("count").collect()]
    assert max(sizes) < 200
    laid.done()
    assert labels(edge_scan.run(g, programs.wcc(), K=2)) == want


def test_large_shards_have_several_tasks(spark, small, monkeypatch):
    """A shard of many edges is written and sorted again by several tasks; it counts as one range still."""
    g = ops.symmetrize(tables.from_tables(spark, small, "part_supplier"))
    program = programs.pagerank(2, g.vertices().count())
    want = {tuple(r) for r in edge_scan.run(g, program).state.collect()}
    monkeypatch.setattr(sorted_shard, "TASK_EDGES", 500)
    plans, scanned = [], sorted_shard.scanned
    monkeypatch.setattr(sorted_shard, "scanned", lambda df: (plans.append(df.rdd.getNumPartitions()), scanned(df))[1])
    out = sorted_shard.run(g, program, P=4)
    assert {tuple(r) for r in out.state.collect()} == want and min(plans) > 4
    assert out.info["open_ranges"] == 16 and out.info["resort_rows"] == 2 * g.edges.count()


def test_shards_by_interval(spark, small):
    g = ops.symmetrize(tables.from_tables(spark, small, "part_supplier"))
    cuts = layout.intervals(g, 4)
    assert len(cuts) == 4 and all(a[1] + 1 == b[0] for a, b in zip(cuts, cuts[1:]))
    out = sorted_shard.run(g, programs.pagerank(2, g.vertices().count()), P=4)
    assert out.info["open_ranges"] == 16 and out.info["resort_rows"] == 2 * g.edges.count() and out.info["resort_seconds"] > 0
    assert all(g.edges.count() <= n for n in out.info["rows_read"])


def test_filter_and_arbitrary_gather(spark, small):
    g = ops.symmetrize(tables.from_tables(spark, small, "geography"))
    assert labels(edge_scan.run(g, programs.wcc_filtered())) == labels(edge_scan.run(g, programs.wcc()))
    near = {}
    for r in g.edges.collect():
        near.setdefault(r["dst"], []).append(r["src"])
    want = {v: sorted(n)[(len(n) - 1) // 2] for v, n in near.items()}
    assert {r["vid"]: r["label"] for r in edge_scan.run(g, programs.median_label(1)).state.collect()} == want


@pytest.mark.parametrize("engine", ["edge_scan", "sorted_shard", "lookahead"])
def test_rank_settles(spark, small, engine):
    g = ops.symmetrize(tables.from_tables(spark, small, "geography"))
    out = engines.run(g, programs.pagerank(None, g.vertices().count(), fixed=False), engine, eps=1e-3)
    long = {r["vid"]: r["rank"] for r in edge_scan.run(g, programs.pagerank(80, g.vertices().count(), fixed=False)).state.collect()} if engine == "edge_scan" else None
    assert 3 < out.info["supersteps"] < 80 and out.info["finished"]
    assert long is None or sum(abs(r["rank"] - long[r["vid"]]) for r in out.state.collect()) < 1e-2


def test_distances(spark):
    """Eccentricities of several sources, the double sweep, and all pairs on a grid, against what the grid's shape says."""
    g = ops.symmetrize(synth.grid(spark, 5))
    run = lambda program: edge_scan.run(g, program)
    got = {r["source"]: (r["ecc"], r["reached"]) for r in programs.eccentricities(run, [0, 12 * 16, 24 * 16]).collect()}
    assert got == {0: (8, 25), 192: (4, 25), 384: (8, 25)}
    assert programs.double_sweep(run, 12 * 16) == [(192, 0, 4), (0, 384, 8)]
    pairs = {(r["source"] // 16, r["vid"] // 16): r["depth"] for r in programs.all_pairs(g).collect()}
    assert pairs == {(a, b): abs(a // 5 - b // 5) + abs(a % 5 - b % 5) for a in range(25) for b in range(25)}
    with pytest.raises(ValueError):
        programs.all_pairs(g, 24)


def test_measures_of_runs(spark, small):
    rows = spark.createDataFrame([("g", "base", 8.0), ("g", "lookahead", 2.0)], "graph string, mode string, seconds double")
    assert {r["mode"]: r["speedup"] for r in metrics.speedups(rows, "base").collect()} == {"base": 1.0, "lookahead": 4.0}
    asked = spark.createDataFrame([(1, 16, 0), (1, 16, 1), (2, 32, 1)], "seq long, vid long, block long")
    index = spark.createDataFrame([(16, 300), (32, 20), (48, 9)], "src long, degree long")
    assert tuple(metrics.access_profile(asked, index).first()) == (2, 2, 320, 25.6)
    assert metrics.timings({"run_seconds": 5.0, "resort_seconds": 2.0, "preprocess_seconds": 1.0}) == {"preprocess_s": 1.0, "run_s": 3.0, "resort_s": 2.0}
    g = ops.symmetrize(tables.from_tables(spark, small, "geography"))
    est = engines.run(g, programs.neighbourhood(1)).state
    exact = g.edges.select("src", "dst").distinct().groupBy(F.col("src").alias("vid")).agg((F.count("*") + 1).alias("size"))
    assert metrics.relative_error(est, exact, "vid", "size_est", "size").agg(F.max("relative_error")).first()[0] <= 0.5


def test_old_states_are_deleted(spark, small):
    import os

    g = ops.symmetrize(tables.from_tables(spark, small, "thin"))
    root = spark.sparkContext.getCheckpointDir().removeprefix("file:")
    before = {os.path.join(a, x) for a, d, _ in os.walk(root) for x in d if x.startswith("rdd-")}
    out = edge_scan.run(g, programs.wcc())
    after = {os.path.join(a, x) for a, d, _ in os.walk(root) for x in d if x.startswith("rdd-")}
    assert out.info["supersteps"] == 15 and len(after - before) <= 3


def test_cuts_forget_boundless_estimates(spark):
    """A join's estimated size is the product of its sides'; over rounds it doubled its digits, to gigabytes."""
    state = lineage.cut(spark.range(20).withColumnRenamed("id", "vid"))
    for _ in range(12):
        state = lineage.cut(state.join(state.select("vid", F.lit(1).alias("one")), "vid").select("vid"))
    assert state._jdf.queryExecution().analyzed().stats().sizeInBytes() < 1 << 64 and state.count() == 20


def test_jump_on_chains_in_order(spark):
    """A chain whose labels rise along it is one class after one round, not after one for every two vertices."""
    out = wcc_jump(ops.symmetrize(synth.path(spark, 200)))
    assert {r["component"] for r in out.state.collect()} == {0} and out.state.count() == 200 and out.info["supersteps"] <= 2


@pytest.mark.parametrize("engine", ["two_phase", "lookahead", "adaptive"])
def test_small_blocks_share_folders(spark, small, engine, monkeypatch):
    """Many blocks of few edges don't have a folder each, and the measures count the same blocks."""
    g = ops.symmetrize(tables.from_tables(spark, small, "thin"))
    options = {"K": 4, "block_edges": 30, "max_steps": 2} | ({"policy": policy.Fixed(0.4)} if engine == "adaptive" else {})
    runs = []
    for lone in (10_000, 0):  # a folder each, and shared ones
        monkeypatch.setattr(layout, "LONE_BLOCKS", lone)
        monkeypatch.setattr(layout, "FOLDER_EDGES", 600)
        out = engines.run(g, programs.wcc(), engine, **options)
        runs.append((sorted(tuple(r) for r in out.metrics.collect()), labels(out), out.info.get("gather_rows")))
    assert runs[0] == runs[1]
    where = lineage.folder(spark, "test")
    found = layout.write_blocks(g, where, 4, block_edges=30)
    folders = {f.rsplit("/", 2)[1] for f in found.read(list(found.sizes)).inputFiles()}
    assert len(found.sizes) > 80 and len(folders) < 30
    some = sorted(found.sizes)[::7]
    got = {r["block"]: r["n"] for r in found.read(some).groupBy("block").agg(F.count("*").alias("n")).collect()}
    assert {b: got[b] for b in some} == {b: found.sizes[b] for b in some}
    assert layout.runs_of([9, 1, 2, 3, 20, 8], 2) == [(1, 9), (20, 20)] and layout.runs_of([5]) == [(5, 5)] and layout.runs_of([]) == []


def test_tests_of_rows_stay_small(spark, small):
    """The test of a row by as many ranges as a read names is left to the JVM's compiler, which takes 8000 bytes of bytecode at most."""
    import re

    g = ops.symmetrize(tables.from_tables(spark, small, "thin"))
    blocks = layout.write_blocks(g, lineage.folder(spark, "test"), 4, block_edges=8)
    some = sorted(blocks.sizes)[::2]
    assert len(blocks.sizes) > layout.LONE_BLOCKS and len(some) > 64
    said = spark._jvm.PythonSQLUtils.explainString(blocks.read(some).select("src", "dst")._jdf.queryExecution(), "codegen")
    assert 0 < max(map(int, re.findall(r"maxMethodCodeSize:(\d+)", said))) < 4000


def test_many_windows_are_one_job(spark, small, monkeypatch):
    """More windows than have jobs of their own: no job for each, as many readers as blocks are held at most, and the same labels."""
    g = ops.symmetrize(tables.from_tables(spark, small, "geography"))
    blocks = layout.write_blocks(g, lineage.folder(spark, "test"), 4, block_edges=8)
    state = loop.cut(loop.with_blocks(loop.initial_state(g, programs.wcc(), 4, "modulo"), blocks.of))
    windows, ahead = [], lookahead.ahead
    monkeypatch.setattr(lookahead, "ahead", lambda read, wanted, most: (windows.append(-(-len(wanted) // most)), ahead(read, wanted, most))[1])
    assert len(blocks.sizes) > 2 * lookahead.WINDOW_JOBS
    assert "Coalesce 2" in plan_of(lookahead.scatter_blocks(blocks, sorted(blocks.sizes), state, programs.wcc(), 190, lanes=32, cache_blocks=2))
    out = lookahead.run(g, programs.wcc(), block_edges=8, cache_pages=2)
    assert labels(out) == labels(wcc_jump(g)) and out.info["blocks_read"][0][2] == 2
    assert all(n <= lookahead.WINDOW_JOBS for n in windows)


def test_all_pairs_of_many_vertices(spark):
    """More than 2000 vertices in pairs of neighbours: each reaches itself and the other one."""
    g = ops.symmetrize(of(spark, [(2 * i, 2 * i + 1) for i in range(1100)]))
    assert {r["depth"]: r["count"] for r in programs.all_pairs(g).groupBy("depth").count().collect()} == {0: 2200, 1: 2200}


def test_ranks_from_cells(spark, monkeypatch):
    """Cells of few edges, a hub's among several, repeated edges, loops and lone vertices give the ranks of joined edges; edges aren't moved again."""
    from edgeflow.plans import cells

    monkeypatch.setattr(cells, "CELL_EDGES", 20)
    rng = random.Random(7)
    pairs = [(rng.randrange(40) * 16, rng.randrange(40) * 16) for _ in range(300)] + [(0, 16 * i) for i in range(60)] + [(32, 48)] * 50
    g = Graph.of(spark.createDataFrame(pairs, "src long, dst long"), spark.createDataFrame([(16 * 900,)], "vid long"))
    laid, program = cells.laid(g), programs.pagerank(None, g.vertices().count(), fixed=False)
    assert laid.tasks > 20 and max(len(k) for k in laid.keys) > 4
    assert sorted(r["vid"] for r in laid.vertices().collect()) == sorted(r["vid"] for r in g.vertices().collect())
    plain, out = edge_scan.run(g, program, eps=0.1), edge_scan.run(g, program, eps=0.1, cells=laid)
    ranks = {r["vid"]: r["rank"] for r in plain.state.collect()}
    assert {r["vid"]: r["rank"] for r in out.state.collect()} == pytest.approx(ranks, abs=1e-12)
    assert (out.info["supersteps"], out.info["edges"]) == (plain.info["supersteps"], len(pairs)) and out.metrics.count() == plain.metrics.count()
    state = spark.createDataFrame([(v, int(v == 32), 1.0, v != 0) for v in ranks], "vid long, deg long, rank double, active boolean")
    met = {r["vid"]: r["u_sum"] for r in laid.combined(state, program).collect()}  # vertices that sources with updates reach, no others
    assert met == {d: pytest.approx(sum(1 for e in pairs if e == (32, d))) for d in {d for a, d in pairs if a == 32}}
    plan = laid.combined(state, program)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan.split("FlatMapCoGroupsInArrow")[1].split("InMemoryTableScan")[0]
    laid.done()
    with pytest.raises(ValueError, match="more than add"):
        edge_scan.run(g, programs.wcc(), cells=laid)
