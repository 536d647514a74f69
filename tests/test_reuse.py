"""Reuse against exact products: worked examples, invariants of the method, policies and plan shapes."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from simreuse.config import ConvSpec, ReuseConfig
from simreuse.functions import cost
from simreuse.functions.numbers import bell, planes, weights
from simreuse.operators import cluster_reuse, dense, kmeans, measures, reuse, unfold
from simreuse.plans import network, planner, policy, relational, training, workloads
from simreuse.sources import inputs
from simreuse.streaming import store

ROWS = "batch_id long, input_id long, row_id long, cells array<long>"


def frame(spark, x, batch=None):
    return spark.createDataFrame([(int(batch[i]) if batch is not None else 0, i // 4, i % 4, [int(v) for v in r]) for i, r in enumerate(x)], ROWS).repartition(3)


def outs(df):
    return np.array([r.out for r in sorted(df.collect(), key=lambda r: (r.input_id, r.row_id))])


@pytest.fixture(scope="module")
def data():
    rng = np.random.default_rng(0)
    base = rng.integers(-500, 500, (6, 10))
    x = base[rng.integers(0, 6, 40)] + rng.integers(-40, 40, (40, 10))
    return x, rng.integers(-9, 9, (10, 3)), rng.integers(-20, 20, (40, 3))


def local_groups(x, cfg):
    """(block, ids, representative of each row) by plain numpy."""
    f = planes(cfg.seed, cfg.n_planes, min(cfg.sub_len, x.shape[1]))
    s, y = reuse.signatures_of(x, cfg, f), np.empty_like(x)
    for b, (lo, hi) in enumerate(cfg.blocks(x.shape[1])):
        for i in np.unique(s[:, b]):
            at = s[:, b] == i
            y[at, lo:hi] = x[at, lo:hi][0] if cfg.representative == "first" else np.floor(x[at, lo:hi].sum(0) / at.sum())
    return s, y


@pytest.mark.parametrize("length", [10, 4, 3])
@pytest.mark.parametrize("rep", ["centroid", "first"])
@pytest.mark.parametrize("lookup", ["broadcast", "shuffle"])
def test_forward_is_exact_product_of_substituted_rows(spark, data, length, rep, lookup):
    x, w, _ = data
    cfg = ReuseConfig(length, 5, representative=rep, lookup=lookup)
    y, signed, groups = reuse.forward(frame(spark, x), w, cfg, bias=np.array([1, 2, 3]))
    assert (outs(y) == local_groups(x, cfg)[1] @ w + np.array([1, 2, 3])).all()
    assert (outs(reuse.reconstructed(signed, groups, cfg, 10)) == local_groups(x, cfg)[1]).all()


@pytest.mark.parametrize("length", [10, 4])
def test_backward(spark, data, length):
    x, w, d = data
    cfg = ReuseConfig(length, 5)
    rows = frame(spark, x)
    key = {(i // 4, i % 4): [int(v) for v in d[i]] for i in range(40)}
    delta = spark.createDataFrame([(a, b, v) for (a, b), v in key.items()], "input_id long, row_id long, delta array<long>")
    signed = reuse.sign(rows.join(delta, ["input_id", "row_id"]).select("batch_id", "input_id", "row_id", "cells", "delta"), cfg, 10)
    groups, grouped = reuse.centroids(signed, cfg, 10), reuse.group_deltas(signed, cfg, 10, 3)
    s, sub = local_groups(x, cfg)
    g = np.zeros((10, 3))
    for r in reuse.weight_grad(groups, grouped, cfg, 10).collect():
        g[r.k, r.m] = r.g
    assert (g == sub.T @ d).all()
    want = np.empty((40, 10))
    for b, (lo, hi) in enumerate(cfg.blocks(10)):
        for i in np.unique(s[:, b]):
            at = s[:, b] == i
            want[at, lo:hi] = np.floor(d[at].sum(0) / at.sum()) @ w[lo:hi].T
    assert (outs(reuse.input_delta(signed, grouped, w, cfg)) == want).all()
    exact = np.zeros((10, 3))
    for r in dense.weight_grad(signed).collect():
        exact[r.k, r.m] = r.g
    assert (exact == x.T @ d).all() and (outs(dense.input_delta(signed, w)) == d @ w.T).all()


def test_equal_rows_and_single_rows_are_exact(spark, data):
    x, w, _ = data
    same = np.repeat(x[:1], 8, 0)
    y, signed, _ = reuse.forward(frame(spark, same), w, ReuseConfig(4, 6))
    assert (outs(y) == same @ w).all()
    assert {r.n_clusters for r in measures.remaining_ratio(signed).collect()} == {1}


def test_ids(spark):
    f = planes("planes", 12, 5)
    rng = np.random.default_rng(1)
    x = rng.integers(-99, 99, (50, 5))
    s = reuse.signatures_of(x, ReuseConfig(5, 12), f)
    assert (reuse.signatures_of(x * 7, ReuseConfig(5, 12), f) == s).all()
    assert (reuse.signatures_of(-x, ReuseConfig(5, 12), f) == (1 << 12) - 1 - s).all()
    assert reuse.signatures_of(np.zeros((1, 5), int), ReuseConfig(5, 12), f)[0, 0] == 0
    assert (reuse.signatures_of(x, ReuseConfig(5, 7), planes("planes", 7, 5)) == s & 127).all()
    assert abs(np.mean([bell(f"t:{i}") for i in range(400)])) < 10000


def test_unfold_and_fold(spark):
    rng = np.random.default_rng(2)
    spec = ConvSpec(5, 4, 2, 3, 2, 1)
    cells = rng.integers(0, 9, (3, 2, 4, 5))
    df = spark.createDataFrame([(i, 0, [int(v) for v in c.ravel()]) for i, c in enumerate(cells)], "input_id long, batch_id long, cells array<long>")
    got = {(r.input_id, r.row_id): r.cells for r in unfold.unfold(df, spec).collect()}
    assert len(got) == 3 * spec.rows_per_input
    for (i, r), v in got.items():
        y, x = divmod(r, spec.out_w)
        assert v == cells[i, :, y : y + 2, x : x + 3].ravel().tolist()
    back = {r.input_id: np.array(r.cells) for r in unfold.fold_back(unfold.unfold(df, spec), spec).collect()}
    times = np.bincount(np.array(spec.index()).ravel(), minlength=spec.cells)
    assert all((back[i] == cells[i].ravel() * times).all() for i in range(3))
    with pytest.raises(Exception, match="cells"):
        unfold.check(df, ConvSpec(4, 4, 2, 3, 2)).collect()


def test_store_equals_closed_form_and_policies(spark, data):
    x, w, _ = data
    rows, cfg = frame(spark, x, np.arange(40) // 10), ReuseConfig(4, 5, representative="first")
    outs_, _, log = cluster_reuse.fold(rows, w, cfg, [0, 1, 2, 3])
    folded = outs_[0].unionByName(outs_[1]).unionByName(outs_[2]).unionByName(outs_[3])
    assert (outs(folded) == outs(cluster_reuse.closed_form(rows, w, cfg))).all()
    rates = {r.batch_id: (r.n_ids, r.n_known) for r in cluster_reuse.reuse_rate(reuse.sign(rows, cluster_reuse.across(cfg), 10)).collect()}
    assert rates == {b["batch_id"]: (b["n_ids"], b["n_known"]) for b in log} and rates[0][1] == 0
    one = rows.where("batch_id = 0")
    for policy_, same in (("stale", True), ("versioned", False), ("refresh", False)):
        kept = cluster_reuse.Store(cfg.with_(weight_policy=policy_))
        a = outs(kept.add(one, w, 0)[0])
        b = outs(kept.add(one, w * 2, 1)[0])
        assert (b == (a if same else a * 2)).all(), policy_


def test_policies():
    assert policy.length_range(ConvSpec(32, 32, 3, 5, 5), True) == (5, 10)
    assert policy.length_range(ConvSpec(32, 32, 64, 5, 5), False) == (5, 40)
    assert policy.length_range(ConvSpec(32, 32, 64, 3, 3), False) == (9, 24)
    assert policy.length_range(ConvSpec(32, 32, 4, 3, 3), False) == (9, 9)
    assert [policy.plane_range(n) for n in (500, 2000, 18000, 60000)] == [(3, 8), (5, 10), (8, 14), (10, 15)]
    c = policy.candidates([40, 20, 10, 5], list(range(10, 16)), 64)
    assert len(c) == 9 and c[5] == (40, 15) and c[-1] == (5, 15)
    assert all(a[0] >= b[0] and a[1] <= b[1] for a, b in zip(c, c[1:]))
    pick = lambda *p, **k: policy.pick_next(len(p), 0, lambda i: p[i], **k)
    assert pick(0.2, 0.25, 0.3) == 2 and pick(0.6, 0.65, 0.7) == 2 and pick(0.5, 0.55, 0.61) == 2
    assert pick(0.0, 0.0, 0.1) == 2 and pick(0.3, 0.34, 0.31) == 1
    assert pick(0.6, 0.6, 0.6) == 2 and pick(0.6, 0.6, 0.6, on_exhausted="stop") == 0
    p = policy.Plateau(patience=2, smooth=0)
    assert [p.update(v) for v in (3, 2, 1, 1, 1)] == [False] * 4 + [True]
    s = policy.Schedule([[(1, 1), (2, 2)], [(3, 3), (4, 4), (5, 5)]])
    assert s.settings(2) == [(2, 2), (5, 5)] and len(s) == 3


def test_costs():
    n, k, m, length = 60, 40, 16, 10
    counts = [5, 9, 20, 60]
    r_c = sum(counts) / 4 / n
    summed = sum((n - c) * m + length * c * m for c in counts)
    assert np.isclose(cost.weight_grad(r_c, k, length) * n * k * m, summed)
    assert np.isclose(cost.weight_grad(r_c, k, k), cost.weight_grad(r_c, k, k, "printed"))
    assert cost.forward(8, 64, 0.5, 10, 0.9) < cost.forward(8, 64, 0.5, 10) and cost.hashing_pays(8, 64, 0.5) and not cost.hashing_pays(40, 64, 0.5)
    assert planner.choose(1000, 4, 60, 64, 5, 0.9).reuse is False and planner.choose(10**9, 4, 8, 64, 10, 0.3).lookup == "shuffle"


def test_kmeans_scopes(spark, data):
    x, _, _ = data
    a = kmeans.assign(frame(spark, x), ReuseConfig(5, 4, clusterer="kmeans"), 10, 3)
    assert {r.n_clusters for r in measures.remaining_ratio(a).collect()} <= {1, 2, 3}
    assert kmeans.assign(frame(spark, x), ReuseConfig(5, 4, scope="input", clusterer="random"), 10, 2).count() == 40


def small_network(seed=1):
    return network.Network(ConvSpec(12, 1, 2, 3), (4, 5), 3, seed, kernel=3)


def test_single_input_scope_clusters_each_input_by_itself():
    """Labels of k-means and of random grouping in input scope are those of every input clustered alone."""
    layer = small_network().layers[0]
    x = np.random.default_rng(2).normal(size=(4 * 10, 6))
    scope = np.repeat(np.arange(4), 10)
    for clusterer in ("kmeans", "random"):
        cfg = ReuseConfig(6, 1, scope="input", clusterer=clusterer)
        got = layer._ids(x, cfg, 3, scope)
        for s in range(4):
            mine = x[scope == s]
            want = kmeans.lloyd(mine, 3, layer.seed, network.ROUNDS) if clusterer == "kmeans" else np.random.Generator(np.random.PCG64([layer.seed, 10])).integers(0, 3, 10)
            assert (got[scope == s] == want).all()
        layer.forward(x, cfg, 3, scope)
        assert len(layer.groups[0][3]) == sum(len(np.unique(got[scope == s])) for s in range(4))


def test_exact_gradients_by_differences():
    net, rng = small_network(), np.random.default_rng(3)
    cells, labels = rng.normal(size=(6, 24)) * 8, rng.integers(0, 3, 6)
    net.head = rng.normal(size=net.head.shape)
    _, grads = net.gradients(cells, labels)
    params = net.params()
    for i, (p, g) in enumerate(zip(params, grads)):
        for _ in range(4):
            at = tuple(rng.integers(0, n) for n in p.shape)
            sides = []
            for step in (1e-5, -1e-5):
                moved = [q.copy() for q in params]
                moved[i][at] += step
                sides.append(net.load(moved).gradients(cells, labels)[0])
            assert np.isclose((sides[0] - sides[1]) / 2e-5, g[at], atol=1e-5), i
        net.load(params)


@pytest.mark.parametrize("length", [9, 4])
def test_both_layers_reuse_like_exact_products_of_substituted_rows(length):
    """Output, weight gradient and input delta of every layer, from the groups of its forward pass."""
    net, rng = small_network(), np.random.default_rng(4)
    cells = rng.normal(size=(5, 24)) * 8
    settings = [ReuseConfig(length, 3), ReuseConfig(length, 4)]
    for layer, (x, y) in zip(net.layers, net.forward(cells, settings)[0]):
        sub = x.copy()
        for lo, hi, inverse, _, reps in layer.groups:
            sub[:, lo:hi] = reps[inverse]
        assert np.allclose(np.maximum(sub @ layer.w + layer.b, 0), y)
        dy = rng.normal(size=y.shape)
        assert np.allclose(layer.weight_grad(x, dy), sub.T @ dy)
        want = np.empty_like(x)
        for lo, hi, inverse, n, _ in layer.groups:
            mean = np.stack([dy[inverse == g].mean(0) for g in range(len(n))])[inverse]
            want[:, lo:hi] = mean @ layer.w[lo:hi].T
        got = layer.input_delta(dy)
        assert np.allclose(got, want) and np.allclose(got.sum(0), (dy @ layer.w.T).sum(0))
        back = layer.fold_back(got, 5)
        assert np.isclose(back.sum(), got.sum())


def test_observations(spark):
    """What the reference observes, on averages over seeds; the exceptions are named."""
    rows = training.observation_checks(spark, "/root/testdata/sf0.01", (1, 2, 3)).collect()
    for r in rows:
        if r.observation in (2, 4, 5) or (r.observation == 1 and r.layer == 0):
            assert r.holds, r
    assert {r.observation for r in rows} == {1, 2, 3, 4, 5}


def test_plans_exchange_no_unfolded_rows(spark):
    rows, n = workloads.source("image", spark, "/root/testdata/sf0.001")
    y, _, _ = reuse.forward(rows, weights(n, 4), ReuseConfig(9, 8, lookup="broadcast"))
    plan = y._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "Cartesian" not in plan and "NestedLoop" not in plan


TEXTS = [None, "", "a", "x" * 64, "y" * 65, "line one\nline two " * 12, "gr\u00fc\u00dfe \U0001f600 " * 20, "x" * 64]


def test_whole_texts_against_sql(spark, tmp_path):
    """Texts of several pieces, with null, empty and non-ASCII ones: every query on texts equals its SQL."""
    import duckdb

    for name, key, column in (("documents", "doc_id", "text"), ("pages", "page_id", "html"), ("conversations", "conv_id", "text")):
        rows = [(i // 2 if name == "conversations" else i, t, ("en", "de")[i % 2]) for i, t in enumerate(TEXTS)]
        spark.createDataFrame(rows, f"{key} long, {column} string, lang string").coalesce(1).write.parquet(str(tmp_path / f"{name}.parquet"))
    db = duckdb.connect()
    for name in ("documents", "pages", "conversations"):
        db.execute(f"CREATE VIEW {name} AS SELECT * FROM '{tmp_path}/{name}.parquet/*.parquet'")
    for name in ("rc_grid_text", "sig_text", "rc_per_document", "rc_per_page", "rc_per_conversation", "zero_share", "unfold_text", "rel_cube_rc", "rel_rollup_rc", "rel_pivot_rc"):
        queries, sqls = {**workloads.Q, **relational.Q}, {**workloads.S, **relational.S}
        got, want = queries[name](spark, str(tmp_path)), db.execute(sqls[name])
        columns = [c[0] for c in want.description]
        assert sorted(got.columns) == sorted(columns)
        key = lambda rows: sorted(str([round(v, 9) if isinstance(v, float) else v for v in r]) for r in rows)
        assert key(got.select(*columns).collect()) == key(want.fetchall()), name
    rows = workloads.inputs.text(spark, str(tmp_path))
    same = unfold.unfold(rows, workloads.inputs.TEXT).exceptAll(unfold.unfold_arrow(rows, workloads.inputs.TEXT))
    assert same.count() == 0


def test_five_characters_fix_a_patch():
    owner, packed = inputs.grams(TEXTS)
    pieces, cells = inputs.piece_cells(TEXTS)
    index = np.array(inputs.TEXT.index())
    assert (inputs.gram_cells(packed) == cells[:, index].reshape(-1, index.shape[1])).all()
    assert (owner == np.repeat(pieces, len(index))).all()


def test_products_of_integers_are_exact():
    rng = np.random.default_rng(1)
    for top in (10, 1 << 20, 1 << 40):
        x, w = rng.integers(-top, top, (7, 5)), rng.integers(-top, top, (5, 3))
        assert (reuse.product(x, w) == x @ w).all()


def test_ragged_rows_raise(spark):
    for rows in ([[1, 2], [3]], [[1, 2], None], [[1, None], [3, 4]]):
        df = spark.createDataFrame([(0, 0, i, r) for i, r in enumerate(rows)], ROWS).coalesce(1)
        with pytest.raises(Exception, match="one length"):
            reuse.sign(df, ReuseConfig(2, 3), 2).collect()


def test_lookup_by_exchange_joins_every_id_once_a_chunk(spark, data):
    """One id for nearly all rows: the join of ids to results reads at most one row of it for each chunk."""
    x, w, _ = data
    same = np.repeat(x[:1], 4000, 0)
    same[:5] = -x[:5]
    cfg = ReuseConfig(10, 5, lookup="shuffle", chunks=7)
    y, signed, groups = reuse.forward(frame(spark, same), w, cfg)
    assert (outs(y) == local_groups(same, cfg)[1] @ w).all()
    plan = y._jdf.queryExecution().executedPlan().toString()
    assert "FlatMapCoGroupsInArrow" in plan and "Cartesian" not in plan and "NestedLoop" not in plan


def test_stream_resumes_and_equals_the_closed_form(spark):
    """Three slices, an end, two more slices: the same folder goes on, ids known before stay known, repeats change nothing."""
    d = "/root/testdata/sf0.001"
    rows, n = workloads.source("events", spark, d)
    w = weights(n, 3)
    size = 200
    parts = [rows.where(f"input_id >= {size * i} and input_id < {size * (i + 1)}").withColumn("batch_id", F.lit(i).cast("long")) for i in range(5)]
    from simreuse.session import work_folder

    path, folder = work_folder(spark, "slices"), work_folder(spark, "resumed")
    numbered = lambda b, k: b.withColumn("batch_id", F.lit(k).cast("long"))
    for upto in ((0, 1, 2), (3, 4)):
        for i in upto:
            parts[i].coalesce(1).write.parquet(f"{path}/part={i}")
        store.reuse_stream(relational.window_stream(spark, path), numbered, w, workloads.EVENT_CFG, folder)
    got = {(r.input_id, r.row_id): r.out for r in spark.read.parquet(f"{folder}/outputs").collect()}
    every = parts[0]
    for p in parts[1:]:
        every = every.unionByName(p)
    want = {(r.input_id, r.row_id): r.out for r in cluster_reuse.closed_form(every, w, workloads.EVENT_CFG).collect()}
    assert got == want and len(got) > 500
    counts = {r.batch_id: (r.n_ids, r.n_known) for r in spark.read.parquet(f"{folder}/counts").collect()}
    rates = {r.batch_id: (r.n_ids, r.n_known) for r in cluster_reuse.reuse_rate(reuse.sign(every, workloads.EVENT_CFG, n)).collect()}
    assert counts == rates
    again = cluster_reuse.Store(workloads.EVENT_CFG, f"{folder}/state")
    out, log = again.add(parts[4], w, 4)
    assert (log["n_ids"], log["n_known"]) == rates[4]
    assert {(r.input_id, r.row_id): r.out for r in out.collect()}.items() <= want.items()


def test_piece_cells_equal_the_columns(spark, tmp_path):
    texts = [None, "", "a", "x" * 64, "y" * 65, "gr\u00fc\u00dfe \U0001f600 " * 20]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    want = inputs.text(spark, str(tmp_path)).orderBy("input_id").collect()
    owner, cells = inputs.piece_cells(texts)
    assert [r.input_id >> inputs.PIECE_BITS for r in want] == owner.tolist() and [r.cells for r in want] == cells.tolist()


def test_training_measures_whole_held_out_texts(spark, tmp_path):
    """All texts open alike, so that only what follows tells the languages apart; groups that stay equal a run in order."""
    rng = np.random.default_rng(4)
    words = {"aa": ["the", "and", "with", "shore"], "bb": ["zwei", "quux", "jjj", "kvk"]}
    rows = [(i, "x" * 64 + "".join(rng.choice(words[x]) + " " for _ in range(120)), x) for i, x in enumerate(["aa", "bb"] * 25)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string").write.parquet(str(tmp_path / "documents.parquet"))
    d, held = str(tmp_path), [r for r in rows if r[0] % 5 == 0]
    n = sum(-(-len(t) // 64) for _, t, _ in held)
    log = training.strategy_compare(spark, d, (1,), 40).collect()
    last = {r.strategy: r for r in log if r.step == 39}
    assert set(last) == set(training.STRATEGIES) and last["dense"].acc > 0.8 and all(r.acc_reuse is not None for r in last.values())
    assert {r.weight_policy for r in log} == {"", "stale", "refresh"}
    saved = {r.strategy: r for r in training.savings_to_target(spark, d, steps=40).collect()}
    assert set(saved) == set(training.STRATEGIES) and saved["dense"].op_saving_all_steps == 0
    settings = [ReuseConfig(10, 8), ReuseConfig(20, 8)]
    got = {(r.layer, r.arm, r.batch_id): r for r in training.cross_batch_effect(spark, d, (1,), settings=settings).collect()}
    assert sum(r.n_inputs for (layer, arm, _), r in got.items() if (layer, arm) == (1, "stored")) == n
    cells, labels, classes = training.sample(spark, d)
    assert len(cells) == sum(-(-len(t) // 64) for i, t, _ in rows if i % 5)
    _, nets = training.train(cells, labels, classes, "dense", 1)
    net = training.network(classes, 1).load(list(nets.values())[-1][0])
    order = training.labelled(spark, d, True).orderBy("doc_id").collect()
    owner, cells = inputs.piece_cells([r.text for r in order])
    labels = np.array([["aa", "bb"].index(r.lang) for r in order])[owner]
    for layer in (0, 1):
        cfg = settings[layer].with_(scope="across", representative="first")
        for i in range(0, n, 10):
            a = net.right(cells[i : i + 10], labels[i : i + 10], training.one_layer(layer, cfg)) / len(labels[i : i + 10])
            r, used = got[layer, "stored", i // 10], net.layers[layer]
            assert (r.accuracy, r.r_c, r.reuse_rate) == (a, used.r_c, used.reuse_rate)
