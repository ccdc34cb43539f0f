"""Worked examples, equalities of engines, and what holds for any input."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from booltensor.operators import algebra as al
from booltensor.operators import measures as me
from booltensor.operators import partition as pt
from booltensor.operators import rowcache as rc
from booltensor.operators import starts as sts
from booltensor.operators import synth as sy
from booltensor.operators import tensor as te
from booltensor.plans import cost_models as cm
from booltensor.plans import experiments as ex
from booltensor.plans.factorize import check_trace, factorize, update_factor
from booltensor.plans.plancheck import count_nodes, require

COO = "i long, j long, k long"


def frame(spark, cells):
    return spark.createDataFrame(list(cells), COO)


def masks(spark, values):
    return spark.createDataFrame([(i, v) for i, v in enumerate(values)], "idx long, mask long")


def test_group_plans():
    assert [w for _, w in rc.plan_groups(18, 10)] == [9, 9]
    assert [w for _, w in rc.plan_groups(10, 15)] == [10]
    assert [w for _, w in rc.plan_groups(60, 15)] == [15] * 4
    assert [w for _, w in rc.plan_groups(31, 15)] == [11, 10, 10]


@given(st.integers(1, 80), st.integers(1, 20))
def test_groups_cover_the_rank(rank, bits):
    plan = rc.plan_groups(rank, bits)
    assert sum(w for _, w in plan) == rank and max(w for _, w in plan) <= max(bits, 1)
    assert max(w for _, w in plan) - min(w for _, w in plan) <= 1


def test_row_sums_by_hand(spark):
    t = rc.row_sums(masks(spark, [1, 3, 4, 0]), 3, 15)
    got = {r.key: sorted(r.s) for r in t.groupBy("key").agg(F.collect_list("s").alias("s")).collect()}
    assert got == {1: [0, 1], 2: [1], 3: [0, 1], 4: [2], 5: [0, 1, 2], 6: [1, 2], 7: [0, 1, 2]}
    bits = rc.RowSums(np.array([1, 3, 4, 0]), 3, 2)
    assert bits.sums(np.array([5, 6]), 1, 3).tolist() == [[1, 1], [1, 1]]


def test_blocks_by_hand(spark):
    got = sorted((r.pid, r.q, r.s_lo, r.s_hi, r.kind) for r in pt.blocks(pt.column_ranges(spark, 20, 3), 5).collect())
    assert got == [(0, 0, 0, 5, 3), (0, 1, 0, 2, 4), (1, 1, 2, 5, 2), (1, 2, 0, 4, 4), (2, 2, 4, 5, 2), (2, 3, 0, 5, 3)]


@settings(deadline=None, max_examples=12)
@given(q=st.integers(1, 60), n=st.integers(1, 12), s=st.integers(1, 12))
def test_at_most_three_kinds(spark, q, n, s):
    r = pt.column_ranges(spark, q, n)
    assert r.agg(F.sum(F.col("hi") - F.col("lo"))).first()[0] == q
    for x in pt.block_census(pt.blocks(r, s)).collect():
        assert x.n_kinds <= 3 and x.n_partial <= 2


def test_unfold_by_hand(spark):
    t = te.BinaryTensor(frame(spark, [(2, 3, 1)]), (3, 4, 2))
    assert [tuple(te.unfold(t, m).first()) for m in (1, 2, 3)] == [(2, 7), (3, 5), (1, 11)]


def test_column_decisions_by_hand(spark):
    """Two rows over two copies of two columns, worked out on paper."""
    t = te.BinaryTensor(frame(spark, [(0, 0, 0), (0, 0, 1), (1, 1, 0), (1, 1, 1)]), (3, 2, 2))
    zero, b, c = masks(spark, [0, 0, 0]), masks(spark, [1, 2]), masks(spark, [1, 3])
    got = [tuple(r) for r in update_factor(t, 1, (zero, b, c), 2).orderBy("idx").collect()]
    assert got == [(0, 1, 0), (1, 2, 1), (2, 0, 0)]


@pytest.mark.parametrize("mode", [1, 2, 3])
@pytest.mark.parametrize("tie", ["zero", "keep"])
def test_engines_agree(spark, mode, tie):
    rng = np.random.default_rng(mode)
    x = rng.random((6, 7, 5)) < 0.3
    t = te.BinaryTensor(frame(spark, [tuple(map(int, c)) for c in np.argwhere(x)]), x.shape)
    f = al.arith_start(spark, x.shape, 4)
    want = sorted(map(tuple, update_factor(t, mode, f, 4, "naive", tie=tie).collect()))
    for engine, more in (("histogram", {}), ("histogram", {"most_masks": 2}), ("cached", {"parts": 1, "bits": 2}), ("cached", {"parts": 3, "bits": 15}), ("cached", {"parts": 7, "bits": 5})):
        assert sorted(map(tuple, update_factor(t, mode, f, 4, engine, tie=tie, **more).collect())) == want


def test_identity_and_error(spark):
    f = tuple(masks(spark, v) for v in ([1, 3, 0], [2, 1], [3, 1, 2]))
    dims = (3, 2, 3)
    assert al.unfold_identity_gap(*f, 2, dims) == 0
    t = te.BinaryTensor(frame(spark, [(0, 0, 0), (1, 1, 1), (2, 1, 2)]), dims)
    rec = al.reconstruct(*f, 2, dims)
    assert me.reconstruction_error(t, *f) == te.xor(t, rec).df.count()


def test_planted_factors_stay(spark):
    f = sy.planted_factors(spark, (12, 12, 12), 4, 0.3)
    t = sy.planted_tensor(spark, (12, 12, 12), 4, 0.3)
    r = factorize(t, 4, 3, init=[f])
    assert r.errors[-1] == 0 and r.converged


def test_trace_never_rises(spark):
    t = sy.noisy(sy.planted_tensor(spark, (14, 14, 14), 3, 0.3), 0.1, 0.1)
    r = factorize(t, 3, 5, n_starts=2)
    assert check_trace(t, r) and r.errors[0] == min(r.start_errors) and r.errors[-1] <= t.df.count()


def test_rank_one_is_found(spark):
    t = te.BinaryTensor(te.outer(*(spark.createDataFrame([(v,) for v in s], "idx long") for s in ([0, 2], [1, 3, 4], [2]))), (4, 5, 3))
    assert te.is_rank1(t)
    assert factorize(t, 1, 2).errors[-1] == 0


@pytest.mark.parametrize("rank", [1, 62])
def test_edge_inputs(spark, rank):
    empty = te.BinaryTensor(frame(spark, [(0, 0, 0)]).limit(0), (3, 2, 4))
    assert factorize(empty, rank, 2, init=[al.arith_start(spark, empty.dims, min(rank, 20))]).errors[-1] == 0
    one = te.BinaryTensor(frame(spark, [(1, 0, 2)]), (2, 1, 3))
    assert factorize(one, rank, 2).errors[-1] == 0


def test_words_beyond_62(spark):
    coo = spark.createDataFrame([(0, 0), (0, 61), (0, 62), (1, 99)], "idx long, r int")
    got = {r.idx: list(r.words) for r in al.to_words(coo, 100).collect()}
    assert got == {0: [1 | 1 << 61, 1], 1: [0, 1 << 37]}


def test_boundary_checks(spark):
    ok = te.BinaryTensor(frame(spark, [(0, 0, 0), (1, 1, 1)]), (2, 2, 2))
    te.require_tensor(ok)
    for bad in ([(0, 0, 0), (0, 0, 0)], [(2, 0, 0)]):
        with pytest.raises(ValueError):
            te.require_tensor(te.BinaryTensor(frame(spark, bad), (2, 2, 2)))


def test_ranged_dictionary_equals_windowed(spark, tmp_path):
    spark.sparkContext.setCheckpointDir(str(tmp_path))
    facts = spark.createDataFrame([(x,) for x in "héllo wörld zebra".split() * 3 + [None, "a", "Ω"]], "w string")
    a, b = (sorted(map(tuple, e(facts, "w").collect())) for e in (te.encode_mode, te.encode_mode_ranged))
    assert a == b and len(a) == 5


def test_noise_counts(spark):
    t = sy.random_tensor(spark, (20, 20, 20), 0.025)
    assert t.df.count() == 200 and te.require_tensor(t)
    assert sy.noisy(t, 0.1, 0.05).df.count() == 210
    more = sy.add_noise(t, 20)
    assert more.df.count() == 220 and more.df.join(t.df, list("ijk"), "left_anti").count() == 20


def test_starts(spark):
    t = sy.planted_tensor(spark, (10, 10, 10), 2, 0.4)
    seeds = sts.fiber_seeds(t, 2, 5).collect()
    a, b, c = (dict(map(tuple, f.collect())) for f in sts.init_fibers(t, 2, 5))
    for s in seeds:
        assert a[s.i] >> s.r & 1 and b[s.j] >> s.r & 1 and c[s.k] >> s.r & 1
    assert sts.empty_components(*(masks(spark, v) for v in ([1, 0], [3, 0], [1, 2])), 2) == [1]


def test_models():
    t = cm.time_terms(1000, 8, 20, 4, 15)
    assert t["tables"] == 4 * 2 * 2**10 * 8 and t["decide"] == 4 * 8 * 20
    assert cm.memory_terms(1000, 8, 20, 4, 2, 15)["unfoldings"] == 3000
    assert cm.shuffle_iter(8, 20, 4, 2, 10) == 10 * 20 * 8 * 6
    assert cm.op_count(8, 20, 10) == 6 * 10 * 20 * 8


def test_run_timed_reports(spark):
    assert cm.run_timed(spark, lambda: 7, 60)[0::2] == ("ok", 7)

    def full():
        raise MemoryError

    assert cm.run_timed(spark, full, 60)[0] == "out of memory"


def test_plans(spark):
    t = sy.random_tensor(spark, (16, 16, 16), 0.05)
    f = al.arith_start(spark, t.dims, 3)
    from booltensor.plans.engines import row_hist

    h = row_hist(t, 1, f[2], f[1])
    require(h, has=("BroadcastHashJoin",), hasnt=("CartesianProduct", "SortMergeJoin"))
    assert count_nodes(h, "HashAggregate") >= 2


def test_filters_reach_the_scan(spark):
    from booltensor.sources.tables import load

    df = load(spark, "/root/testdata/sf0.001", "lineitem").filter("l_discount >= 0.09").select("l_partkey")
    require(df, has=("PushedFilters: [IsNotNull(l_discount)", "ReadSchema: struct<l_partkey:bigint,l_discount:double>"))


def test_local_engine_equals_spark(spark):
    rng = np.random.default_rng(4)
    x = ex.planted(9, 2, 0.4, rng)
    ones = np.argwhere(x)
    start = ex.fiber_start(ones, x.shape, 2, np.random.default_rng(1))
    f = tuple(masks(spark, v.tolist()) for v in start)
    e = ex.sweep(ones, start, 2)
    from booltensor.plans.factorize import update_factors

    t = te.BinaryTensor(frame(spark, [tuple(map(int, c)) for c in ones]), x.shape)
    got, error = update_factors(t, f, 2)
    assert error == e and [r.mask for r in got[0].orderBy("idx").collect()] == start[0].tolist()


def test_accuracy_trend(spark):
    """Ours is nearer to the input than the walk baseline, and error grows with additive noise."""
    s = [{"name": "add", "value": v, "density": 0.2, "rank": 4, "add": v, "delete": 0.1} for v in (0.1, 0.4)]
    got = {(r["value"], r["method"]): r["error"] for r in ex.accuracy(spark, s, 30, 4, 5, 2).collect()}
    assert got[0.1, "ours"] < got[0.4, "ours"]
    assert got[0.1, "ours"] < got[0.1, "walk"] and got[0.4, "ours"] < got[0.4, "walk"]


def test_stores(spark, tmp_path):
    from booltensor.sources import store

    t = sy.random_tensor(spark, (8, 8, 8), 0.05)
    store.save_tensor(t, str(tmp_path / "t"), buckets=3)
    back = store.load_tensor(spark, str(tmp_path / "t"))
    assert back.dims == t.dims and te.xor(t, back).df.count() == 0
    (tmp_path / "c.tsv").write_text("1\t2\t3\n1\t2\t3\nx\t1\t1\n")
    assert [tuple(r) for r in store.read_coo(spark, str(tmp_path / "c.tsv")).collect()] == [(1, 2, 3)]
    assert [tuple(r) for r in store.read_coo(spark, str(tmp_path / "c.tsv"), "text").collect()] == [(1, 2, 3)]
    spark.dataSource.register(store.RandomTensorSource)
    r = spark.read.format("random_tensor").option("dims", "4,4,4").option("ones", "50").load()
    assert r.count() == 50 and r.filter("i >= 4 OR j >= 4 OR k >= 4").count() == 0


def test_stream_equals_batch(spark, tmp_path):
    from booltensor.sources.tables import load
    from booltensor.streaming import windows as sw

    ev = load(spark, "/root/testdata/sf0.001", "events")
    ev.repartition(3).write.parquet(str(tmp_path / "ev"))
    s = sw.event_stream(spark, str(tmp_path / "ev"), ev.schema)
    q = sw.tumbling(s, "1 day", late="40 days").writeStream.outputMode("complete").format("memory").queryName("tumble").trigger(availableNow=True).start()
    q.awaitTermination()
    got = sorted(map(tuple, spark.table("tumble").collect()))
    assert got == sorted(map(tuple, sw.tumbling(ev, "1 day").collect()))


def test_baselines(spark):
    from booltensor.operators import baselines as ba

    cells = [(i, j, k) for i in range(5) for j in range(5) for k in range(5)] + [(8, 8, 8)]
    t = te.BinaryTensor(frame(spark, cells), (10, 10, 10))
    blocks = ba.walk_blocks(t, 2, n_walks=6, restarts=4)
    assert [(r.ones, r.density) for r in blocks.collect()] == [(125, 1.0)]
    f = ba.blocks_to_factors(blocks, 2, t.dims)
    assert me.reconstruction_error(t, *f) == 1
    assert ba.walk_merge(blocks, t, 0.1).count() == 1
    assert ba.assoc_als(t, 2, 2, engine="histogram").errors[-1] <= 1
    with pytest.raises(MemoryError):
        ba.association(te.unfold(t, 1), max_columns=3)


def test_cp_real_fit_rises(spark):
    from booltensor.operators.cp_real import cp_real

    t = sy.planted_tensor(spark, (8, 8, 8), 2, 0.4)
    for nonneg in (False, True):
        fits = cp_real(t, 2, 3, nonneg=nonneg)[1]
        assert all(b >= a - 1e-6 for a, b in zip(fits, fits[1:], strict=False))


def test_nway_equals_three_way(spark):
    from booltensor.plans.factorize import update_factors
    from booltensor.plans.nway import factorize_nway

    t = sy.random_tensor(spark, (9, 8, 7), 0.1)
    f = al.arith_start(spark, t.dims, 3)
    _, errors = factorize_nway(t.df, ("i", "j", "k"), t.dims, f, 3, 1)
    assert errors == [update_factors(t, f, 3)[1]]


def test_exhaustive_rank(spark):
    from booltensor.plans.nway import boolean_rank_exhaustive

    block = [(i, j, k) for i in (0, 1) for j in (0, 1) for k in (0, 2)]
    t = te.BinaryTensor(frame(spark, block), (3, 3, 3))
    assert boolean_rank_exhaustive(t) == 1
    both = te.BinaryTensor(frame(spark, {*block, (2, 2, 1)}), (3, 3, 3))
    assert boolean_rank_exhaustive(both) == 2 and boolean_rank_exhaustive(both, 1) is None
    assert factorize(both, 2, 3).errors[-1] >= 0
    with pytest.raises(ValueError):
        boolean_rank_exhaustive(te.BinaryTensor(t.df, (5, 3, 3)))


def test_table_functions(spark):
    from booltensor.functions.table_functions import register_tables, words_count

    register_tables(spark)
    keys = spark.sql("SELECT key, lowest, rest FROM bt_subsets(3)").collect()
    assert all(k.key == (0 if k.key == 0 else k.rest | 1 << k.lowest) for k in keys) and len(keys) == 8
    w = spark.createDataFrame([([3, 1],), ([],)], "w array<long>")
    assert [r[0] for r in w.select(words_count("w")).collect()] == [3, 0]


def test_streamed_rows_equal_batch(spark, tmp_path):
    """Row decisions from state over several micro-batches are those of one batch from empty rows."""
    from booltensor.plans.engines import row_hist
    from booltensor.streaming.upkeep import redecide_rows, refit_on_batches

    t = sy.random_tensor(spark, (6, 8, 7), 0.15)
    _, b, c = al.arith_start(spark, t.dims, 3)
    zero = masks(spark, [0] * 6)
    want = {r.idx: (r.mask, r.err) for r in update_factor(t, 1, (zero, b, c), 3).collect()}
    t.df.repartition(3).write.parquet(str(tmp_path / "in"))
    s = spark.readStream.schema(COO).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    g = s.join(b.select(F.col("idx").alias("j"), F.col("mask").alias("mj")), "j").join(c.select(F.col("idx").alias("k"), F.col("mask").alias("mk")), "k")
    g = g.select(F.col("i").alias("row"), F.col("mj").bitwiseAND(F.col("mk")).alias("g"))
    q = redecide_rows(g, c, b, 3).writeStream.outputMode("update").format("memory").queryName("rows").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "ck")).start()
    q.awaitTermination()
    last = {}
    for r in spark.table("rows").orderBy("ones").collect():
        last[r.idx] = (r.mask, r.err)
    assert last == {i: want[i] for i in last} and set(last) == {r.row for r in row_hist(t, 1, c, b).select("row").distinct().collect()}
    q = refit_on_batches(s, str(tmp_path / "store"), t.dims, (zero, b, c), 1, 3, str(tmp_path / "out")).trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "ck2")).start()
    q.awaitTermination()
    final = spark.read.parquet(str(tmp_path / "out"))
    top = final.agg(F.max("batch")).first()[0]
    assert {r.idx: (r.mask, r.err) for r in final.filter(F.col("batch") == top).collect()} == want


def test_bucketed_tables_need_no_exchange(spark):
    from booltensor.plans.engines import row_hist
    from booltensor.sources.store import save_bucketed

    t = sy.random_tensor(spark, (12, 10, 8), 0.1)
    save_bucketed(t, "bt_bucketed", "i", 4)
    try:
        stored = te.BinaryTensor(spark.table("bt_bucketed"), t.dims)
        a, b, c = al.arith_start(spark, t.dims, 3)
        lists = row_hist(stored, 1, c, b).groupBy("row").agg(F.collect_list(F.struct("g", "cnt")))
        require(lists, most_exchanges=0)
        assert te.xor(stored, t).df.count() == 0
    finally:
        spark.sql("DROP TABLE bt_bucketed")


def test_truth_error(spark):
    truth = sy.planted_tensor(spark, (10, 10, 10), 2, 0.4)
    f = sy.planted_factors(spark, (10, 10, 10), 2, 0.4)
    assert me.truth_error(truth, *f) == 0 and me.reconstruction_error(sy.noisy(truth, 0.1, 0.1), *f) > 0


@pytest.mark.parametrize("rank", [1, 4, 9])
def test_lattice_sums_equal_pairs(rank):
    from booltensor.operators import lattice as la

    rng = np.random.default_rng(rank)
    a, b = ((rng.integers(0, 1 << rank, 60), rng.integers(1, 9, 60)) for _ in range(2))
    want = {}
    for m, n in zip(*a):
        for p, q in zip(*b):
            want[int(m & p)] = want.get(int(m & p), 0) + int(n * q)
    for most in (1 << 20, 0):
        g, cells = la.common_masks(a, b, rank, most)
        assert {int(x): int(c) for x, c in zip(g, cells) if c} == want
    x = la.dense(*a, rank)
    every = range(1 << rank)
    assert la.subset_sums(x).tolist() == [sum(int(x[k]) for k in every if k & m == k) for m in every]
    assert la.superset_sums(x).tolist() == [sum(int(x[k]) for k in every if k & m == m) for m in every]


def test_large_ranks_without_gathered_histograms(spark):
    """The bit-by-bit way ends at any rank and gives what the other engines give."""
    from booltensor.plans.engines import update_cached, update_histogram, update_naive

    t = sy.random_tensor(spark, (9, 8, 7), 0.2, 3)
    rank = 30
    f = [sts.init_bernoulli(spark, n, rank, 0.15, 5, 0, m) for m, n in enumerate(t.dims, 1)]
    outs = [update_histogram(t, 1, f[0], f[2], f[1], rank, most_masks=1), update_histogram(t, 1, f[0], f[2], f[1], rank), update_naive(t, 1, f[0], f[2], f[1], rank), update_cached(t, 1, f[0], f[2], f[1], rank)]
    rows = [sorted((r.idx, r.mask, r.err) for r in o.collect()) for o in outs]
    assert rows[0] == rows[1] == rows[2] == rows[3] and len(rows[0]) == 9


def test_cached_engine_moves_the_ones_once(spark):
    """What each bit reads is the persisted layout itself, without an exchange of ones."""
    from booltensor.operators.partition import engine_layout

    t = sy.random_tensor(spark, (12, 10, 8), 0.2, 3)
    layout = engine_layout(t, 1, 4).persist()
    assert layout.count() == t.df.count() + 4
    plan = layout.select("pid", "q", "p", "row")._jdf.queryExecution().executedPlan().toString()
    above = plan.split("InMemoryRelation")[0]
    assert "InMemoryTableScan" in above and "Exchange" not in above
    layout.unpersist()


def test_first_rows_of_ranges(spark):
    df = spark.range(5000).selectExpr("id", "pmod(hash(id), 1000) AS h")
    for n in (0, 1, 777, 4999, 5000, 9000):
        want = [r.id for r in df.orderBy("h", "id").limit(n).collect()]
        assert sorted(want) == sorted(r.id for r in sy.first_rows(df, F.col("h"), 1000, ["id"], n, most=-1).collect())
    assert sorted(tuple(r) for r in sy.random_tensor(spark, (9, 9, 9), 0.1).df.collect()) == sorted(tuple(r) for r in sy.first_rows(sy.random_tensor(spark, (9, 9, 9), 0.1).df, F.col("i"), 9, ["j", "k"], 73, most=-1).collect())


def test_all_starts_in_one_job_equal_single_ones(spark):
    from booltensor.plans.factorize import first_sweeps, starting_sets, update_factors

    t = sy.random_tensor(spark, (11, 9, 8), 0.15, 4)
    sets = list(starting_sets(t, 4, 3, "fibers", 7, 0.1)) + list(starting_sets(t, 4, 2, "bernoulli", 7, 0.2))
    rows = lambda f: [sorted((r.idx, r.mask) for r in m.collect()) for m in f]
    for (got, e), start in zip(first_sweeps(t, sets, 4), sets, strict=True):
        want, error = update_factors(t, start, 4)
        assert e == error and rows(got) == rows(want)


def test_four_modes_by_dictionaries(spark):
    from booltensor.plans.nway import encode_modes

    df = spark.createDataFrame([("x", 5, "a", 1), ("y", 9, "a", 1), ("x", 5, "a", 1), ("z", None, "b", 2), ("y", 5, "b", 3)], "p string, q int, r string, s int")
    ones, dims, dicts = encode_modes(df, ["p", "q", "r", "s"])
    assert dims == [2, 2, 2, 2] and sorted(map(tuple, ones.collect())) == [(0, 0, 0, 0), (1, 0, 1, 1), (1, 1, 0, 0)]
    assert [r.label for r in dicts[1].orderBy("idx").collect()] == [5, 9]


def test_timed_runs_end(spark):
    """A run of many jobs is stopped soon after its budget, wherever it is."""
    import time

    def long():
        while True:
            spark.range(100).count()
            time.sleep(0.05)

    status, seconds, _ = cm.run_timed(spark, long, 1.0)
    assert status == "out of time" and seconds < 30 and spark.range(3).count() == 3


def test_like_rows_are_decided_once():
    """Thousands of rows that meet the same masks equally often, as the words of few documents do: as decided one by one, by few decisions."""
    from booltensor.plans.engines import Greedy

    rng = np.random.default_rng(6)
    g = np.arange(1024)
    cells = rng.integers(1, 50, 1024)
    kinds = [(int(rng.integers(1024)), h := rng.choice(1024, rng.integers(0, 24), replace=False).tolist(), rng.integers(1, 400, len(h)).tolist()) for _ in range(60)] + [(5, [0], [3]), (5, [0], [4]), (5, None, None)]
    for tie in ("zero", "keep"):
        one, calls = Greedy(g, cells, 10, tie), []
        own = one.decide
        one.decide = lambda *x, own=own, calls=calls: calls.append(1) or own(*x)
        for a, h, n in kinds:
            h_, n_ = list(reversed(h or [])), list(reversed(n or []))
            assert one.row(a, h, n) == one.row(a, h_, n_) == own(a, np.array(h or [], np.int64), np.array(n or [], np.int64))
        calls.clear()
        for k in range(5000):
            one.row(5, [0, 1 << k % 10], [k, 1])
        assert len(calls) <= 10


def test_rows_of_a_batch_are_decided_at_once():
    """All rows of a batch together as one by one, rows without ones among them; the row by row way is not taken."""
    import pyarrow as pa

    from booltensor.plans.engines import Greedy

    rng = np.random.default_rng(7)
    for rank, few in ((10, 1024), (10, 3), (22, 40)):
        g = np.unique(rng.integers(0, 1 << rank, few))
        cells = rng.integers(1, 50, len(g))
        masks = rng.integers(0, 1 << rank, 200)
        gs = [None if not r % 7 else rng.choice(g, rng.integers(0, len(g) // 2 + 1), replace=False).tolist() for r in range(200)]
        ns = [None if x is None else rng.integers(1, 400, len(x)).tolist() for x in gs]
        for tie in ("zero", "keep"):
            one = Greedy(g, cells, rank, tie)
            want = [one.decide(int(a), np.array(h or [], np.int64), np.array(n or [], np.int64)) for a, h, n in zip(masks, gs, ns, strict=True)]
            if rank == 10:
                one.decide = None
            a, e = one.rows(pa.array(masks), pa.array(gs, pa.list_(pa.int64())), pa.array(ns, pa.list_(pa.int64())))
            assert list(zip(a.tolist(), e.tolist(), strict=True)) == want


def test_factorize_leaves_the_callers_cache(spark):
    t = sy.random_tensor(spark, (12, 12, 12), 0.1)
    held = t.persist()
    assert held.count() and held.is_cached
    factorize(held, 2, max_iter=1)
    assert held.is_cached
    held.unpersist()
    factorize(t, 2, max_iter=1)
    assert not t.is_cached


def _groups(spark, seed=3):
    rng = np.random.default_rng(seed)
    cells = np.argwhere(rng.random((14, 6)) < 0.4)
    return spark.createDataFrame([(int(u), int(k)) for u, k in cells], "u long, k long")


def test_pairs_equal_their_ones(spark):
    """A tensor of pairs, kept as the members of groups, against the same with all its ones written out."""
    from booltensor.operators.pairs import pair_fibre, pair_seeds, pair_tensor
    from booltensor.plans.engines import row_hist

    p = pair_tensor(_groups(spark).persist(), (14, 14, 6))
    t = te.BinaryTensor(p.df.persist(), p.dims)
    ones = {tuple(x) for x in t.df.collect()}
    assert p.count() == len(ones) > 100 and all((j, i, k) in ones and i != j for i, j, k in ones)
    rng = np.random.default_rng(4)
    f = tuple(masks(spark, rng.integers(0, 16, n).tolist()) for n in p.dims)
    for mode, (slow, fast) in {1: (2, 1), 2: (2, 0), 3: (1, 0)}.items():
        a, b = (sorted(map(tuple, row_hist(x, mode, f[slow], f[fast]).collect())) for x in (p, t))
        assert a == b
    seeds = pair_seeds(p, 5, 42)
    own = [tuple(x) for x in seeds.select("i", "j", "k").collect()]
    assert len(set(own)) == 5 and set(own) <= ones
    for m in "ijk":
        others = [x for x in "ijk" if x != m]
        assert sorted(map(tuple, pair_fibre(p, seeds, m).collect())) == sorted(map(tuple, t.df.join(seeds.select("r", *others), others).select(m, "r").collect()))
    start = [sts.init_fibers(p, 3)]
    a, b = (factorize(x, 3, max_iter=1, init=start) for x in (p, t))
    assert a.errors == b.errors and check_trace(t, a)
    assert all(x.orderBy("idx").collect() == y.orderBy("idx").collect() for x, y in zip(a.factors, b.factors, strict=True))
    few = pair_tensor(spark.createDataFrame([(0, 0), (1, 0)], "u long, k long"), (2, 2, 1))
    assert pair_seeds(few, 5, 1).count() == 2


def test_one_large_group_of_pairs(spark):
    """40 000 members of one group are 1.6 thousand million ones; they are counted and factorised without being written out."""
    from booltensor.operators.pairs import pair_tensor

    n = 40_000
    t = pair_tensor(spark.range(n).selectExpr("id AS u", "0L AS k"), (n, n, 1))
    assert t.count() == n * (n - 1)
    assert factorize(t, 1, max_iter=1).errors[-1] == n  # all but the diagonal


def test_starts_are_made_once(spark, monkeypatch):
    """The first sweep reads starts that are held, not their plans over all ones, which each of its jobs would run again."""
    from booltensor.plans import factorize as fz

    seen, own = [], fz.update_factors
    monkeypatch.setattr(fz, "update_factors", lambda t, factors, *a, **k: seen.append(factors) or own(t, factors, *a, **k))
    fz.factorize(sy.random_tensor(spark, (9, 8, 7), 0.1), 2, max_iter=0)
    assert not any("Join" in f._jdf.queryExecution().optimizedPlan().toString() for f in seen[0])
