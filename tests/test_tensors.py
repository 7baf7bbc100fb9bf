import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from tensorspark.operators import algebra as A
from tensorspark.operators import fit as D
from tensorspark.operators import hypergraph as H
from tensorspark.operators import kernel as K
from tensorspark.operators import placement as P
from tensorspark.operators import tensor as T
from tensorspark.sources import coo
from tensorspark.sources.catalog import toy3

SHAPE, RANK = (5, 4, 6), 3


@pytest.fixture(scope="module")
def case(spark):
    rng = np.random.default_rng(1)
    dense = rng.integers(0, 4, SHAPE) * (rng.random(SHAPE) < 0.5)
    dense[-1, -1, -1] = 2
    rows = [(*map(int, c), float(dense[c])) for c in zip(*np.nonzero(dense))]
    t = T.SparseTensor(spark.createDataFrame(rows, "i1 long, i2 long, i3 long, x double").cache(), 3, SHAPE)
    factors = {m: A.test_factor(spark, m, n, RANK) for m, n in zip(t.modes, SHAPE)}
    return dense.astype(float), t, factors, {m: mat(f) for m, f in factors.items()}


def mat(df, size=None):
    got = df.orderBy("idx").toPandas()
    out = np.zeros((size or len(got), sum(c[0] == "u" for c in got)))
    out[got["idx"]] = got[[c for c in got if c[0] == "u"]]
    return out


def expected(dense, f, mode):
    names = {1: "ijk,jr,kr->ir", 2: "ijk,ir,kr->jr", 3: "ijk,ir,jr->kr"}
    return np.einsum(names[mode], dense, *(f[m] for m in (1, 2, 3) if m != mode))


@pytest.mark.parametrize("method", K.METHODS)
def test_kernels_agree_with_einsum(case, method):
    dense, t, factors, f = case
    for mode in (1, 2, 3):
        assert np.array_equal(mat(K.mode_kernel(t, factors, mode, method, fill=True), SHAPE[mode - 1]), expected(dense, f, mode))


@pytest.mark.parametrize("place", [P.place_block, P.place_random, P.place_random_coarse])
def test_placed_kernels_agree_and_exchange_nothing_in_place(case, place):
    dense, t, factors, f = case
    p = place(t, 4)
    for mode in (1, 2, 3):
        assert np.array_equal(mat(P.placed_kernel(t, p, factors, mode), SHAPE[mode - 1]), expected(dense, f, mode))
    placed = P.materialise(t, p, 1)
    local = {m: P.delivered(factors[m], placed.select("part", F.col(f"i{m}").alias("idx")).distinct(), 4) for m in (2, 3)}
    plan = K.local_partials(placed, local, 3, 1)._jdf.queryExecution().executedPlan().toString()
    above = plan[: plan.index("SortMergeJoin")]
    assert not re.search(r"Exchange", above)


def test_worked_example(spark):
    t = toy3(spark)
    assert tuple(H.model_size(H.coarse_hypergraph(t)).first()) == (9, 9, 27)
    h = H.fine_hypergraph(t)
    assert tuple(H.model_size(h).first()) == (12, 9, 18)
    by_index = spark.createDataFrame([(f"{m}:{i}", i) for m in (1, 2, 3) for i in range(3)], "vid string, part int")
    assert H.cut_size(H.coarse_hypergraph(t), by_index).first()[0] == 18
    rows = by_index.unionByName(spark.createDataFrame([("0:0-1-2", 0), ("0:1-2-0", 1), ("0:2-0-1", 2)], "vid string, part int"))
    assert H.cut_size(h, rows).first()[0] == 6


def test_als_matches_numpy(case):
    dense, t, factors, f = case
    m = D.als_fit(t, RANK, 3, None, init=factors)
    g, lam = dict(f), None
    for _ in range(3):
        for mode in (1, 2, 3):
            others = [k for k in (1, 2, 3) if k != mode]
            v = np.prod([g[k].T @ g[k] for k in others], axis=0)
            raw = expected(dense, g, mode) @ np.linalg.pinv(v)
            lam = np.linalg.norm(raw, axis=0)
            g[mode] = raw / lam
    hat = np.einsum("r,ir,jr,kr->ijk", lam, g[1], g[2], g[3])
    assert np.allclose(m.lambdas, lam)
    assert m.history[-1][1] == pytest.approx(1 - np.linalg.norm(dense - hat) / np.linalg.norm(dense), abs=1e-9)
    assert D.fit_of(t, m) == pytest.approx(m.history[-1][1], abs=1e-9)


def test_gradient_against_differences(case):
    dense, t, factors, f = case
    g = D.cp_gradient(t, factors).toPandas()
    loss = lambda f: 0.5 * np.sum((dense - np.einsum("ir,jr,kr->ijk", f[1], f[2], f[3])) ** 2)
    e = 1e-4
    up, down = ({k: v.copy() for k, v in f.items()} for _ in range(2))
    up[2][1, 0] += e
    down[2][1, 0] -= e
    got = g[(g["mode"] == 2) & (g["idx"] == 1)]["g0"].iloc[0]
    assert got == pytest.approx((loss(up) - loss(down)) / (2 * e), rel=1e-5)


def test_planted_tensor_is_recovered(spark):
    t, _ = D.planted(spark, (6, 5, 4), 1, seed=3)
    assert D.als_fit(t, 1, 5, None).history[-1][1] > 1 - 1e-6


def test_rows_go_to_parts_that_hold_their_nonzeros(case):
    _, t, _, _ = case
    q = P.place_random(t, 3)
    p = P.Placement(3, "fine", H.assign_rows(t, q.nz_parts, 3, eps=10.0, how="exact"), q.nz_parts, "exact")
    got = P.check_dual(t, p).first()
    assert got["outside"] == 0 and got["cut"] == got["fold"] == got["expand"]


def test_rows_are_assigned_greedily_at_any_size(spark, case, monkeypatch):
    _, t, _, _ = case
    monkeypatch.setattr(H, "EXACT_ROWS", 0, raising=False)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 3)
    try:
        nz = P.place_random(t, 3).nz_parts
        got = {(r["mode"], r["idx"]): r["owner"] for r in H.assign_rows(t, nz, 3, how="exact").collect()}
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    rows, want = nz.collect(), {}
    for m in t.modes:
        sets = {}
        for r in rows:
            sets.setdefault(r[f"i{m}"], set()).add(r["part"])
        load = [0, 0, 0]
        for i in sorted(sets, key=lambda i: (-len(sets[i]), i)):
            p = min(sorted(sets[i]), key=lambda q: load[q])
            p = load.index(min(load)) if load[p] + 1 > max(1.05 * len(sets) / 3, 1) else p
            load[p] += 1
            want[m, i] = p
    assert got == want


def test_partitioner_keeps_all_and_is_not_worse(case):
    _, t, _, _ = case
    p = H.place_fine_hyper(t, 3, rounds=1)
    assert p.nz_parts.count() == t.nz.count()
    assert H.block_cut(t, p.nz_parts) <= min(H.block_cut(t, H._nonzeros(t, H._start(t, m, 3))) for m in t.modes)


def test_ids_by_ranges_equal_ids_by_one_sort(spark):
    df = spark.range(5000).select((F.col("id") * 7919 % 5003).cast("string").alias("k"))
    a, b = (T.dictionary(df, "k", small=n).orderBy("key").collect() for n in (10**6, 10))
    assert a == b


def test_matricization_round_trip_and_text(case, spark, tmp_path):
    _, t, _, _ = case
    for stride in ("dense", "printed"):
        for mode in (1, 2, 3):
            back = T.dematricize(T.matricize(t, mode, stride), mode, SHAPE) if stride == "dense" else None
            if back is not None:
                assert sorted(back.collect()) == sorted(t.nz.collect())
    coo.write_coo_text(t, str(tmp_path / "coo"))
    assert sorted(coo.read_coo_text(spark, str(tmp_path / "coo")).nz.collect()) == sorted(t.nz.collect())


def test_empty_tensor(spark):
    t = T.SparseTensor(spark.createDataFrame([], "i1 long, i2 long, i3 long, x double"), 3)
    assert t.shape == (0, 0, 0) and T.slice_profile(t).count() == 0 and P.place_block(t, 4).owners.count() == 0


def test_start_columns_are_independent_at_any_rank(spark):
    for rank in (10, 16):
        for m in (1, 2, 3):
            u = A.start_factor(spark, m, 60, rank).orderBy("idx").drop("idx").toPandas().to_numpy()
            assert np.linalg.matrix_rank(u) == rank and (u > 0).all() and (u <= 1).all()
            n = u / np.linalg.norm(u, axis=0)
            assert np.abs(n.T @ n - np.eye(rank)).max() < 0.95


def test_norms_and_both_ways_of_an_update(spark):
    t = D.planted(spark, (6, 5, 4), 2)[0]
    short, long = (D.als_fit(t, 2, 3, None, short=k) for k in (1 << 20, 0))
    assert abs(short.history[-1][1] - long.history[-1][1]) < 1e-9 and D.congruence(short, long) > 1 - 1e-9
    most = D.als_fit(t, 2, 3, None, norm="max", short=0)
    assert abs(most.history[-1][1] - short.history[-1][1]) < 1e-9 and abs(D.congruence(most, short) - 1) < 1e-9
    assert abs(most.factors[1].agg({"u0": "max"}).first()[0] - 1) < 1e-12
    with pytest.raises(ValueError):
        D.als_fit(t, 2, 1, norm="l3")


def test_gram_product_and_pseudo_inverse():
    g = {1: np.array([[2.0, 1.0], [1.0, 3.0]]), 2: np.array([[1.0, 4.0], [4.0, 5.0]]), 3: np.eye(2)}
    assert np.array_equal(A.gram_product(g, 3), [[2.0, 4.0], [4.0, 15.0]]) and np.array_equal(A.gram_product(g), [[2.0, 0.0], [0.0, 15.0]])
    for v in (g[1], np.array([[1.0, 2.0], [2.0, 4.0]]), np.zeros((2, 2))):
        assert np.allclose(A.pinv(v), np.linalg.pinv(v))


def test_hypergraph_limits_hold_and_a_wrong_owner_shows(spark):
    rng = np.random.default_rng(3)
    rows = {(int(b * 5 + rng.integers(5)), int(b * 5 + rng.integers(5)), int(b * 5 + rng.integers(5)), 1.0) for b in range(3) for _ in range(70)}
    t = T.SparseTensor(spark.createDataFrame(list(rows), "i1 long, i2 long, i3 long, x double"), 3, (15, 15, 15))
    p = H.place_fine_hyper(t, 3, eps=0.05, rounds=1)
    loads = [r["count"] for r in p.nz_parts.groupBy("part").count().collect()]
    assert sum(loads) == len(rows) and max(loads) <= 1.05 * len(rows) / 3 + 1
    assert H.block_cut(t, p.nz_parts) < 0.4 * H.block_cut(t, P.place_random(t, 3).nz_parts)
    right = P.check_dual(t, p).first()
    assert right["fold"] == right["expand"] == right["cut"] + right["outside"]
    part = {r["nid"]: r["lam"] for r in H.connectivity(H.fine_hypergraph(t, rows=False), p.nz_parts.select(H.nz_id(t).alias("vid"), "part")).collect()}
    assert sum(x - 1 for x in part.values()) == right["cut"]
    moved = P.Placement(3, "fine", p.owners.selectExpr("mode", "idx", "cast((owner + 1) % 3 as int) as owner"), p.nz_parts, "moved")
    wrong = P.check_dual(t, moved).first()
    assert wrong["outside"] > right["outside"] and wrong["expand"] > right["expand"]


def test_clusters_are_placed_within_their_limits():
    rng = np.random.default_rng(1)
    nets = [np.array([3 * b + k for k in range(3)]) for b in range(8) for _ in range(3)]
    loads = rng.integers(1, 3, (24, 1)).astype(float)
    part = H.place_clusters(loads, nets, np.ones(len(nets)), 4, np.array([loads.sum() / 4 + 3]))
    assert np.bincount(part, loads[:, 0], 4).max() <= loads.sum() / 4 + 3
    assert sum(len(set(part[x])) - 1 for x in nets) <= 9


def test_part_of_a_placed_store_and_the_coordinate_source(spark, tmp_path):
    t = D.planted(spark, (4, 3, 2), 1)[0]
    placed = P.materialise(t, P.place_random(t, 2))
    P.save_placed(placed, "placed_store", 2)
    back = P.load_placed(spark, "placed_store")
    assert back.count() == 24
    spark.sql("DROP TABLE placed_store")
    P.save_parts(placed, str(tmp_path / "parts"))
    one = P.load_parts(spark, str(tmp_path / "parts"), [1])
    assert "PartitionFilters: [isnotnull(part" in one._jdf.queryExecution().toString() or one.count() < 24
    coo.write_coo_text(t, str(tmp_path / "coo"))
    (tmp_path / "coo" / "more.txt").write_text("# a comment\n9 1 1 2.5 # after an entry\n")
    coo.register_coo(spark)
    got = spark.read.format("coo").option("split", "40").load(str(tmp_path / "coo"))
    assert sorted(map(tuple, got.collect())) == sorted([*map(tuple, t.nz.select("i1", "i2", "i3", "x").collect()), (8, 0, 0, 2.5)])
    assert coo.read_coo_text(spark, str(tmp_path / "coo")).nz.count() == 25
    (tmp_path / "c.csv").write_text("0,1,2.5\n1,x,3\n")
    good, bad = coo.read_coo_csv(spark, str(tmp_path / "c.csv"), 2)
    assert [tuple(r) for r in good.nz.collect()] == [(0, 1, 2.5)] and [r["bad"] for r in bad.collect()] == ["1,x,3"]


def test_a_start_over_the_limits_is_fitted_and_tiers_cut_less(spark):
    """Two modes of skewed slices, as words in texts: single, some, and in every text."""
    rng = np.random.default_rng(3)
    texts, cells = 60, set()
    for c in range(texts):
        cells |= {(c, w) for w in range(24)}  # in every text
        cells |= {(c, 100 + int(w)) for w in rng.integers(0, 400, 20)}
        cells |= {(c, 10_000 + 100 * c + k) for k in range(16)}  # in this text alone
    t = T.SparseTensor(spark.createDataFrame([(*c, 1.0) for c in sorted(cells)], "i1 long, i2 long, x double").cache(), 2, (texts, 20_000))
    parts = 48
    single = [H.block_cut(t, H._nonzeros(t, H._start(t, m, parts))) for m in t.modes]
    assert H.block_cut(t, H._nonzeros(t, H._tiered_start(t, parts))) < 0.9 * min(single)
    h = H.fine_hypergraph(t, rows=False)
    vertices = H.weighted(h)
    heavy = vertices.select("vid", F.when(F.xxhash64("vid") % 4 == 0, 0).otherwise(F.pmod(F.xxhash64("vid"), F.lit(parts))).cast("int").alias("part")).cache()
    most = H.limits(vertices, parts, 0.05)
    assert max(H.loads_of(vertices, heavy).values()) > most[0]
    import tensorspark.operators.hypergraph as module

    kept, module.CLUSTERS = module.CLUSTERS, 0  # given starts alone
    try:
        got = H.partition_hypergraph(h, parts, 0.05, 0, [heavy])
    finally:
        module.CLUSTERS = kept
    assert max(H.loads_of(vertices, got).values()) <= most[0] and got.count() == len(cells)


def test_wide_models_count_what_their_pins_count(spark, tmp_path):
    """Cuts from the nonzeros equal those of the stored hypergraphs, each move alone lowers the cut, and what is superseded is deleted."""
    rng = np.random.default_rng(5)
    cells = sorted({tuple(map(int, rng.integers(0, 14, 3))) for _ in range(160)})
    t = T.SparseTensor(spark.createDataFrame([(*c, 1.0) for c in cells], "i1 long, i2 long, i3 long, x double").cache(), 3, (14, 14, 14))
    fine, coarse, parts = H.fine_hypergraph(t, rows=False), H.coarse_hypergraph(t), 4
    state = t.nz.select(*t.ids, F.pmod(F.xxhash64(*t.ids), F.lit(parts)).cast("int").alias("part")).cache()
    counts = H.tally(t, state).cache()
    now = counts.count() - counts.select("net").distinct().count()
    assert now == H.block_cut(t, state) == H.cut_of(fine, state.select(H.nz_id(t).alias("vid"), "part"))
    moves = H.move_nonzeros(t, counts, {}, parts, 100, 0).collect()
    assert moves
    for r in moves[:2]:
        one = (F.col("i1") == r["i1"]) & (F.col("i2") == r["i2"]) & (F.col("i3") == r["i3"])
        assert H.block_cut(t, state.withColumn("part", F.when(one, r["moved"]).otherwise(F.col("part")))) < now
    name = lambda c: F.concat_ws(":", F.floor(F.col(c) / 14) + 1, F.col(c) % 14)
    owner = spark.range(42).select(F.col("id").alias("vid"), F.pmod(F.xxhash64("id"), F.lit(parts)).cast("int").alias("part")).cache()
    counts = H.touching(t, t.nz, owner).cache()
    now = counts.count() - 42
    cut = lambda df: H.cut_of(coarse, df.select(name("vid").alias("vid"), "part"))
    assert now == cut(owner)
    vertices = owner.select("vid", F.lit(0).alias("kind"), F.lit(1).cast("long").alias("w"))
    for r in H.move_indices(t, t.nz, vertices, owner, counts, parts, {0: 42}, 0, lambda df: df.cache()).collect()[:2]:
        assert cut(owner.withColumn("part", F.when(F.col("vid") == r["vid"], r["moved"]).otherwise(F.col("part")))) < now
    import os

    from tensorspark.sources import store

    old = store.Cut(spark).table(state)
    assert os.path.isdir(old.stored_at)
    store.let_go(spark, old)
    assert not os.path.isdir(old.stored_at)


@pytest.mark.parametrize("stretch", [1, 1 << 28])
def test_moves_store_neither_the_nonzeros_nor_the_whole_tally_again(spark, monkeypatch, stretch):
    """With ids that fit into one number and with ids that don't: the tally after moves is that of the nonzeros, and only what moves is stored."""
    rng = np.random.default_rng(5)
    cells = sorted({tuple(map(int, rng.integers(0, 14, 3) * stretch)) for _ in range(160)})
    n = 13 * stretch + 1
    t = T.SparseTensor(spark.createDataFrame([(*c, 1.0) for c in cells], "i1 long, i2 long, i3 long, x double").cache(), 3, (n, n, n))
    assert H.packs(t) == (stretch == 1)
    start = t.nz.select(*t.ids, F.pmod(F.xxhash64(*t.ids), F.lit(4)).cast("int").alias("part")).cache()
    monkeypatch.setattr(H, "best_start", lambda *a: start)
    monkeypatch.setattr(H, "cluster_start", lambda *a: None)
    from tensorspark.sources.store import Cut

    stored, table = [], Cut(spark).table

    def cut(df):
        stored.append({*df.columns})
        return table(df)

    nz, counts = H.partition_nonzeros(t, 4, 0.5, 1, cut)
    assert H.block_cut(t, nz) < H.block_cut(t, start) and nz.count() == len(cells)
    rows = lambda df: sorted(map(tuple, df.select("net", "part", "n").collect()))
    assert rows(counts) == rows(H.tally(t, nz))
    assert not any({"i1", "part"} <= c for c in stored)


def test_the_order_of_methods_places_one_tensor(spark, monkeypatch):
    from tensorspark.plans import experiments as E

    made, build = [], E.tensor

    def tensor(*a, **b):
        made.append(a)
        return build(*a, **b)

    monkeypatch.setattr(E, "tensor", tensor)
    monkeypatch.setattr(E, "_MADE", {})
    monkeypatch.setattr(H, "place_coarse_hyper", lambda t, parts, **_: P.place_block(t, parts))
    monkeypatch.setattr(H, "place_fine_hyper", lambda t, parts, **_: P.place_random(t, parts))
    got = E._order("market3")(spark, "/root/testdata/sf0.001").collect()
    assert [r["method"] for r in got] == ["fine_random", "coarse_block", "coarse_hyper", "fine_hyper"]
    assert len(made) == 1


@pytest.mark.parametrize("near", [0, 32 << 20])
def test_values_of_long_modes_are_broadcast_in_runs(spark, monkeypatch, near):
    """Joined or broadcast, values of indices and routes are those of brute force, and a mode of 3,000 indices is broadcast in three rows."""
    rng = np.random.default_rng(7)
    cells = sorted({(int(a), int(b), int(c)) for a, b, c in zip(rng.integers(0, 3000, 60), rng.integers(0, 5, 60), rng.integers(0, 2500, 60))})
    t = T.SparseTensor(spark.createDataFrame([(*c, 1.0) for c in cells], "i1 long, i2 long, i3 long, x double").cache(), 3, (3000, 5, 2500))
    monkeypatch.setattr(P, "NEAR_BYTES", near, raising=False)
    sent, broadcast = [], F.broadcast
    monkeypatch.setattr(F, "broadcast", lambda df: sent.append(df.count()) or broadcast(df))
    owner = {(m + 1, c[m]): (7 * c[m] + m) % 4 for c in cells for m in range(3)}
    first = {1: 0, 2: 3000, 3: 3005}
    part = spark.createDataFrame([(first[m] + i, o) for (m, i), o in owner.items()], "vid long, part int").cache()
    pins = {(first[m] + c[m - 1], first[k] + c[k - 1], c) for c in cells for m in (1, 2, 3) for k in (1, 2, 3) if k != m} | {(first[m] + i, first[m] + i, None) for m, i in owner}
    at = {first[m] + i: o for (m, i), o in owner.items()}
    want = {}
    for net, vid, _ in pins:
        want.setdefault((net, at[vid]), []).append(vid)
    assert {(r["net"], r["part"]): (r["n"], r["lo"], r["hi"]) for r in H.touching(t, t.nz, part).collect()} == {k: (len(v), min(v), max(v)) for k, v in want.items()}
    p = P.Placement(4, "coarse", spark.createDataFrame([(m, i, o) for (m, i), o in owner.items()], "mode int, idx long, owner int").cache(), None, "coarse_some")
    met = {(m, c[m - 1], owner[m, c[m - 1]], owner[k, c[k - 1]]) for c in cells for m in (1, 2, 3) for k in (1, 2, 3) if k != m}
    assert sorted(map(tuple, P.routes(t, p).collect())) == sorted(x for x in met if x[2] != x[3])
    some = P.attached(t, t.nz, part.filter("vid <> 3001"), "v", [2]).collect()
    assert len(some) == len(cells) and all(r["v2"] == (None if r["i2"] == 1 else owner[2, r["i2"]]) for r in some)
    assert max(sent, default=0) <= 6 and bool(sent) == bool(near)
