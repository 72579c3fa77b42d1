"""Worked examples, invariants and edge cases of layouts, products, partitioners and solvers."""

import collections
import itertools
import types

import numpy as np
import pytest
from pyspark.sql import functions as F

from gridspan.functions.mixing import mix
from gridspan.functions.surface import mix_int
from gridspan.operators import eigen as E
from gridspan.operators import graph_parts as G
from gridspan.operators import iterative as I
from gridspan.operators import layout as L
from gridspan.operators import matrix as X
from gridspan.operators import measures as M
from gridspan.operators import parts as P
from gridspan.operators import spmv as S
from gridspan.plans import published as T
from gridspan.sources import generators, graphs, tables


def entries_of(spark, pairs, both=True):
    rows = {(int(i), int(j)) for i, j in pairs}
    if both:
        rows |= {(j, i) for i, j in rows}
    return spark.createDataFrame([(i, j, 1.0) for i, j in sorted(rows)], "i LONG, j LONG, v DOUBLE")


def dense(df, n):
    a = np.zeros((n, n))
    for r in df.collect():
        a[r["i"], r["j"]] += r["v"]
    return a


PATH = [(k, k + 1) for k in range(7)]


def test_mix_is_portable(spark):
    rows = spark.range(0, 3_000_000_000, 7_654_321).select("id", mix(F.col("id"), 5).alias("h")).collect()
    assert all(mix_int(r["id"], 5) == r["h"] for r in rows)


def test_six_parts_on_a_grid(spark):
    """3 x 2 grid: row coordinate a mod 3, column coordinate b div 3, numbered down the columns."""
    df = spark.createDataFrame([(a, b) for a in range(6) for b in range(6)], "a INT, b INT")
    got = {(r["a"], r["b"]): r["part"] for r in df.select("a", "b", L.grid_part(F.col("a"), F.col("b"), L.GridShape(3, 2)).alias("part")).collect()}
    assert [got[0, b] for b in range(6)] == [0, 0, 0, 3, 3, 3]
    assert [got[4, b] for b in range(6)] == [1, 1, 1, 4, 4, 4]
    assert [got[5, b] for b in range(6)] == [2, 2, 2, 5, 5, 5]
    assert all(got[a, a] == a for a in range(6))
    for grid, want in ((L.GridShape(6, 1), lambda a, b: a), (L.GridShape(1, 6), lambda a, b: b)):
        flat = df.select("a", "b", L.grid_part(F.col("a"), F.col("b"), grid).alias("part")).collect()
        assert all(r["part"] == want(r["a"], r["b"]) for r in flat)


@pytest.fixture(scope="module")
def scale_free(spark):
    e = generators.rmat(spark, 7, 4).cache()
    return e, X.vertices(e, 128).cache(), 128


@pytest.mark.parametrize("shape", [(4, 1), (1, 4), (2, 2), (3, 2), (2, 3), (5, 1)])
def test_every_layout_gives_the_product(spark, scale_free, shape):
    e, v, n = scale_free
    grid = L.GridShape(*shape)
    x = S.integer_vector(v)
    xs = np.zeros(n)
    for r in x.collect():
        xs[r["i"]] = r["x"]
    want = dense(e, n) @ xs
    for parts in (P.block_parts(v, n, grid.p), P.random_parts(v, grid.p)):
        for swapped in (False, True):
            lay = L.grid_layout(e, parts, grid, swapped)
            got = np.zeros(n)
            for r in S.multiply(lay, x).collect():
                got[r["i"]] = r["x"]
            assert (got == want).all()
            m = M.measures(lay).first()
            assert max(m["max_sent"], m["max_received"]) <= grid.message_bound
            own = {r["i"]: r["owner"] for r in lay.owners.collect()}
            loops = L.grid_layout(v.select("i", F.col("i").alias("j"), F.lit(1.0).alias("v")), parts, grid, swapped)
            assert all(own[r["i"]] == r["part"] for r in loops.placed.collect())


def test_volume_of_rows_is_connectivity(spark, scale_free):
    e, v, n = scale_free
    parts = P.random_parts(v, 6)
    assert M.connectivity_volume(e, parts).first()[0] == M.total_volume(L.row_layout(e, parts, 6)).first()["volume"]


def test_swap_is_transpose_on_square_grids(spark, scale_free):
    e, v, n = scale_free
    parts = P.block_parts(v, n, 4)
    a, b = (M.measures(L.grid_layout(e, parts, L.GridShape(2, 2), s)).first() for s in (False, True))
    assert a["nnz_imbalance"] == b["nnz_imbalance"] and (a["volume_expand"], a["volume_fold"]) == (b["volume_fold"], b["volume_expand"])


def test_blocked_and_broadcast_agree(spark, scale_free):
    e, v, n = scale_free
    lay = L.grid_layout(e, P.random_parts(v, 4), L.GridShape(2, 2))
    x = S.integer_vector(v)
    runs = [{r["i"]: r["x"] for r in S.multiply(lay, x, s).collect()} for s in ("routed", "naive", "blocked", "broadcast")]
    assert all(r == runs[0] for r in runs)


def test_local_phase_has_no_exchange(spark, scale_free):
    e, v, n = scale_free
    m = S.assemble(L.grid_layout(e, P.block_parts(v, n, 4), L.GridShape(2, 2)))
    from gridspan.session import LOOP_CONF, settings

    with settings(spark, {**LOOP_CONF, "spark.sql.autoBroadcastJoinThreshold": "-1"}):  # as for sides of any size
        plan = S.local_multiply(m, S.expand(m, S.integer_vector(v)))._jdf.queryExecution().executedPlan().toString()
    seen, hidden = [], None
    for line in plan.splitlines():  # what lies below a cached relation doesn't run again
        depth = len(line) - len(line.lstrip(" :+-"))
        if hidden is not None and depth > hidden:
            continue
        hidden = depth if "InMemoryRelation" in line else None
        seen.append(line)
    # from the sum down to the nonzeros: partial and final sums, a join, a sort, but no exchange
    scan = next(k for k, x in enumerate(seen) if "InMemoryTableScan" in x and "v#" in x)
    assert "Join" in "".join(seen[:scan]) and "Exchange" not in "".join(seen[:scan])


def shuffled_rows(spark, action):
    """Rows that the stages of an action have written to shuffles, as run."""
    store = spark.sparkContext._jsc.sc().statusStore()

    def written(first):
        spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(30_000)
        total, k = 0, first
        while True:
            try:
                total += store.lastStageAttempt(k).shuffleWriteRecords()
            except Exception:  # no such stage: the ids end here, but for skipped ones
                if k > first + 400:
                    return total
            k += 1

    mark = spark.range(3).repartition(2).count() and max(spark.sparkContext.statusTracker().getJobInfo(j).stageIds[-1] for j in spark.sparkContext.statusTracker().getJobIdsForGroup(None)[:50])
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(30_000)
    action()
    return written(mark + 1)


def test_product_as_run_moves_no_nonzeros(spark, scale_free):
    """Under default settings the shuffles of multiply_placed carry x, its copies for the parts and the partial sums."""
    e, v, n = scale_free
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")  # as for sides of any size
    try:
        m = S.assemble(L.grid_layout(e, P.block_parts(v, n, 4), L.GridShape(2, 2)))
        x = S.integer_vector(v).persist()
        copies, sums, entries = m.routes.count(), m.placed.select("pkey", "i").distinct().count(), x.count()
        assert shuffled_rows(spark, lambda: S.multiply_placed(m, x)) == entries + copies + sums
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    want = {r["i"]: r["x"] for r in S.multiply_naive(e, S.integer_vector(v)).collect()}
    assert {r["i"]: r["x"] for r in S.multiply_placed(m, x).collect()} == want
    twice = S.multiply_placed_block(m, x.select("i", F.array("x", F.col("x") * 2).alias("x")), 2)
    assert {r["i"]: tuple(r["x"]) for r in twice.collect()} == {i: (a, 2 * a) for i, a in want.items()}


def test_pagerank_over_a_layout(spark, scale_free):
    e, v, n = scale_free
    m = S.assemble(L.grid_layout(I.link_matrix(e), P.random_parts(v, 4), L.GridShape(2, 2)))
    plain, placed = ({r["i"]: r["rank"] for r in I.pagerank(e, v, n, steps=3, spread=s).collect()} for s in (None, I.placed_operator(m)))
    assert plain.keys() == placed.keys() and all(abs(plain[i] - placed[i]) < 1e-12 for i in plain)


def test_edge_cases(spark):
    empty = spark.createDataFrame([], "i LONG, j LONG, v DOUBLE")
    v = X.vertices(empty, 5)
    lay = L.grid_layout(empty, P.block_parts(v, 5, 4), L.GridShape(2, 2))
    row = M.measures(lay).first()
    assert row["volume"] == 0 and row["max_sent"] == 0
    assert S.multiply(lay, S.integer_vector(v)).count() == 0
    star = entries_of(spark, [(0, k) for k in range(1, 51)])
    sv = X.vertices(star, 51)
    one = M.measures(L.row_layout(star, P.block_parts(sv, 51, 1), 1)).first()
    assert one["nnz_imbalance"] == 1.0 and one["volume"] == 0
    more = M.measures(L.row_layout(star, P.block_parts(sv, 51, 64), 64)).first()
    assert more["nnz_imbalance"] == 32.0  # the hub's 50 nonzeros against a mean of 100 / 64
    with pytest.raises(ValueError, match="no part"):
        P.external_parts(sv, P.block_parts(sv, 51, 4).where("i > 0"), 4)


def test_laplacian_of_small_graphs(spark):
    k3 = entries_of(spark, [(0, 1), (1, 2), (0, 2)])
    assert np.allclose(np.linalg.eigvalsh(dense(X.laplacian(k3), 3)), [0, 1.5, 1.5])
    path = entries_of(spark, PATH)
    assert abs(np.linalg.eigvalsh(dense(X.laplacian(path), 8)).max() - 2) < 1e-12
    assert np.allclose(dense(X.laplacian(path, "comb"), 8).sum(axis=1), 0)
    assert np.allclose(dense(X.laplacian(path, "rw"), 8).sum(axis=1), 0)


def test_components_and_compact_ids(spark):
    e = entries_of(spark, [(10, 20), (20, 30), (50, 60)])
    assert {r["i"]: r["component"] for r in X.component_labels(e).collect()} == {10: 10, 20: 10, 30: 10, 50: 50, 60: 50}
    assert X.largest_component(e).count() == 4
    compact, ids = X.compact_ids(e)
    assert {r["i"]: r["k"] for r in ids.collect()} == {10: 0, 20: 1, 30: 2, 50: 3, 60: 4}
    assert compact.count() == 6


def planted(spark, blocks=4, size=25, seed=1):
    rng = np.random.default_rng(seed)
    pairs = []
    for b in range(blocks):
        ids = range(b * size, (b + 1) * size)
        pairs += [(i, j) for i, j in itertools.combinations(ids, 2) if rng.random() < 0.3]
    pairs += [(b * size, ((b + 1) % blocks) * size + 3) for b in range(blocks)]
    return entries_of(spark, pairs), blocks * size


def test_graph_parts_recover_planted_blocks(spark):
    e, n = planted(spark)
    v = X.vertices(e, n)
    parts = G.graph_parts(v, e, 4, weights="rows", tol=0.1)
    cut = M.edge_cut(e, parts).first()["cut"]
    random_cut = M.edge_cut(e, P.random_parts(v, 4)).first()["cut"]
    assert cut <= 0.25 * random_cut
    size = [r["count"] for r in parts.groupBy("part").count().collect()]
    assert len(size) == 4 and max(size) <= 1.15 * n / 4
    hyper = G.hypergraph_parts(v, e, 4, weights="rows", tol=0.1, start=parts)
    assert M.connectivity_volume(e, hyper).first()[0] <= M.connectivity_volume(e, parts).first()[0]


@pytest.mark.parametrize("alone", [0, 300])
def test_graph_parts_beyond_the_driver_keep_structure(spark, monkeypatch, alone):
    """Small bounds stand for a large graph: coarsening goes on, or stalls at vertices without edges."""
    monkeypatch.setattr(G, "DRIVER_ROWS", 60)
    e, n = planted(spark, blocks=4, size=60)
    v = X.vertices(e, n + alone)
    parts = G.graph_parts(v, e, 4, weights="rows", tol=0.1, levels=1, rounds=1)
    cut = M.edge_cut(e, parts).first()["cut"]
    assert parts.count() == n + alone and cut <= 0.25 * M.edge_cut(e, P.random_parts(v, 4)).first()["cut"]
    assert max(r["count"] for r in parts.groupBy("part").count().collect()) <= 1.15 * (n + alone) / 4


def test_tiny_cut_is_near_the_optimum(spark):
    pairs = [(0, 1), (1, 2), (0, 2), (2, 3), (3, 4), (4, 5), (3, 5)]
    e = entries_of(spark, pairs)
    parts = {r["i"]: r["part"] for r in G.graph_parts(X.vertices(e, 6), e, 2, weights="rows", tol=0.01).collect()}
    best = min(sum(m[i] != m[j] for i, j in pairs) for m in itertools.product((0, 1), repeat=6) if sum(m) == 3)
    assert sum(parts[i] != parts[j] for i, j in pairs) == best == 1


def test_eigenpairs_against_dense(spark, scale_free):
    e, v, n = scale_free
    lap = X.laplacian(e).cache()
    want = np.sort(np.linalg.eigvalsh(dense(lap, n)))[::-1]
    r = E.krylov_schur(I.operator_of(lap), v, k=3, tol=1e-4, max_basis=10)
    assert r.restarts >= 1 and np.allclose(r.values, want[:3], atol=1e-3)
    assert E.orthogonality(r) < 1e-6 and max(E.eigen_residuals(I.operator_of(lap), r)) < 1e-3


def test_conjugate_gradient_and_power(spark):
    path = entries_of(spark, PATH)
    eye = spark.range(8).select(F.col("id").alias("i"), F.col("id").alias("j"), F.lit(1.0).alias("v"))
    a = X.laplacian(path, "comb").unionByName(eye).groupBy("i", "j").agg(F.sum("v").alias("v"))
    b = spark.range(8).select(F.col("id").alias("i"), (F.col("id") + 1).cast("double").alias("x"))
    x, _, _ = I.conjugate_gradient(I.operator_of(a), b, 1e-10)
    want = np.linalg.solve(dense(a, 8), np.arange(1, 9.0))
    assert np.allclose([r["x"] for r in x.orderBy("i").collect()], want, atol=1e-6)
    value, _, _ = I.power_iteration(I.operator_of(a), b, 1e-10, 100)
    assert abs(value - np.linalg.eigvalsh(dense(a, 8)).max()) < 1e-3


def test_published_claims(spark):
    s = T.reduction_summary(T.published(spark)).first()
    assert (s["instances"], s["wins"]) == (42, 41)
    assert (s["least"], s["most"]) == (-0.0592, 0.816) or abs(s["most"] - 0.816) < 2e-3
    assert abs(s["mean"] - 0.328) < 2e-3 and abs(s["median"] - 0.286) < 3e-3
    at1 = {r["layout"]: r["share"] for r in T.performance_profile(T.published(spark), (1.0, 2.0), most_p=4096).where("factor = 1.0").collect()}
    assert at1["2D-GP/HP"] == 0.975


def test_files_round_trip(spark, tmp_path):
    e = entries_of(spark, PATH)
    for fmt in ("json", "orc", "parquet"):
        e.write.format(fmt).save(f"{tmp_path}/{fmt}")
        assert tables.read_edges(spark, f"{tmp_path}/{fmt}", fmt).exceptAll(e).count() == 0
    e.write.option("sep", "\t").csv(f"{tmp_path}/csv")
    assert tables.read_edges(spark, f"{tmp_path}/csv").exceptAll(e).count() == 0
    (tmp_path / "m.mtx").write_text("%%MatrixMarket matrix coordinate pattern symmetric\n% note\n4 4 3\n1 1\n2 1\n4 3\n")
    got = {(r["i"], r["j"]) for r in tables.read_coordinate_text(spark, f"{tmp_path}/m.mtx").collect()}
    assert got == {(0, 0), (1, 0), (0, 1), (3, 2), (2, 3)}
    P.save_parts(P.block_parts(spark.range(8).withColumnRenamed("id", "i"), 8, 2), f"{tmp_path}/parts", "path", "block", 2)
    assert P.load_parts(spark, f"{tmp_path}/parts", "path", "block", 2).count() == 8


def test_whole_graph_is_compacted_and_filtered(spark, sf_dir):
    from gridspan.workloads import QUERIES

    e = graphs.entries(spark, sf_dir, "customer_part")
    ids = e.select(F.explode(F.array("i", "j")).alias("i")).distinct().count()
    got = QUERIES["compact_ids_whole"](spark, sf_dir).agg(F.count(F.lit(1)), F.max(F.greatest("i", "j")), F.min(F.least("i", "j"))).first()
    assert tuple(got) == (e.count(), ids - 1, 0)
    edges = [(r["i"], r["j"]) for r in graphs.entries(spark, sf_dir, "doc_token").collect()]
    n, degree = graphs.vertex_count(spark, sf_dir, "doc_token"), collections.Counter(i for i, _ in edges)
    part = {r["i"]: r["part"] for r in P.block_parts(spark.range(n).withColumnRenamed("id", "i"), n, 16).collect()}
    want = [i for i, j in edges if i < j and degree[i] > 1 and part[i] != part[j]]
    assert tuple(QUERIES["edge_filter_cut"](spark, sf_dir).first()) == (len(want), sum(want))


def test_commute_times_of_all_entries(spark, sf_dir, monkeypatch):
    from gridspan.plans.study import Graph
    from gridspan.workloads import solvers

    e = entries_of(spark, PATH)
    lap = X.laplacian(e)
    values, vectors = np.linalg.eigh(dense(lap, 8))
    u = spark.createDataFrame([(i, vectors[i, ::-1].tolist()) for i in range(8)], "i LONG, u ARRAY<DOUBLE>")
    r = types.SimpleNamespace(values=values[::-1], vectors=u)
    monkeypatch.setattr(solvers, "solved", lambda *_: (Graph(spark, "test:path", e, 8), lap, r))
    assert {x["name"]: x["got"] for x in solvers.spectral_uses(spark, sf_dir).collect()} == {"clusters": 1, "anomaly": 1, "commute": 1}
