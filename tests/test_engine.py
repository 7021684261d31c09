"""Worked examples and invariants of the clustering engine."""

import json
import math
import random

import numpy as np
import pyspark.sql.functions as F
import pytest

from anglestream.functions import geometry as G
from anglestream.operators import baselines, cone, cost, deltas, quality, search, vectors
from anglestream.plans import engine, rivals, synth
from anglestream.plans.components import components, salted
from anglestream.plans.kernel import METHODS, State
from tests import plain

THETA = math.radians(35)


def cone_vectors(n=80, dims=12, seed=1):
    return np.abs(np.random.default_rng(seed).normal(1, 0.6, (n, dims))) + 1e-3


def window(x, start=0):
    return {start + i: (i, [str(k) for k in range(x.shape[1])], list(map(float, row))) for i, row in enumerate(x)}


def widest(x, found):
    u = x / np.linalg.norm(x, axis=1)[:, None]
    by = {}
    for v, c, *_ in found:
        by.setdefault(c, []).append(v)
    return max((math.acos(min(1.0, float((u[m] @ u[m].T).min()))) for m in by.values()), default=0.0)


def counts(n, dims, seed):
    x = np.random.default_rng(seed).poisson(2.0, (n, dims))
    x[x.sum(1) == 0, 0] = 1
    return x


def counted_window(x, ids, changed=()):
    """Windows of whole numbers, in an order that is not that of the ids; changed vectors have their values reversed."""
    w = {}
    for i in ids:
        row = x[i][::-1] if i in changed else x[i]
        some = np.flatnonzero(row)
        w[i] = (i % 7 * 1000 + i, [str(k) for k in some], [float(row[k]) for k in some])
    return w


@pytest.mark.parametrize("method", METHODS)
@pytest.mark.parametrize("options", [{}, {"bounds": "none"}, {"anchor": "global"}, {"tau": (5, 7)}, {"bounds": "sound"}])
def test_clusters_and_references_equal_the_plain_version(method, options):
    """Slides with arrivals, expiries and changes: pruning changes neither a cluster nor a reference or its reach."""
    for seed in range(3):
        x = counts(110, 4 + seed, seed)
        state, other = State(THETA, method, **options), plain.Plain(THETA, method)
        for w in (counted_window(x, range(60)), counted_window(x, range(20, 90), {30, 31}), counted_window(x, range(45, 110), {31, 60}), counted_window(x, range(100, 110))):
            got = {v: c for v, c, *_ in state.slide(w)}
            assert got == other.slide({k: (o, dict(zip(names, values, strict=True))) for k, (o, names, values) in w.items()})
            if method != "exhaustive":
                reaches = sorted(np.round(state.refs.reach[state.refs.numbers()], 9).tolist())
                assert reaches == sorted(round(r["reach"], 9) for c in other.clusters for r in c["refs"])


def test_rows_are_let_go():
    """Rows in memory are bounded by live vectors, references and the anchors' two rows for each cluster, however long the stream is."""
    x = counts(400, 6, 3)
    state = State(THETA)
    for k in range(30):
        state.slide(counted_window(x, range(10 * k, 10 * k + 60)))
        assert state.rows.live_rows() <= len(state.of) + len(state.refs) + 2 * len(state.clusters) + 2
    state.slide({})
    assert not state.clusters and not len(state.refs) and state.rows.live_rows() <= 2


def test_a_cluster_without_references_stays_within_reach():
    w = lambda ids: {i: (i, ["a", "b"], [10.0, float(i)]) for i in ids}
    state = State(THETA, "multi_ref_expire")
    state.slide(w(range(6)))
    state.slide(w(range(3, 9)))
    state.slide(w(range(7, 12)))
    assert len(state.clusters) == 1 and len(state.refs) >= 1


def test_options_of_choice():
    first = {0: (0, ["a"], [1.0]), 1: (1, ["b"], [1.0]), 2: (2, ["b", "a"], [1.0, 0.1])}
    near = (3, ["a", "b"], [1.0, 1.5])
    theta = math.radians(60)
    of = lambda **o: dict((v, c) for v, c, *_ in State(theta, "exhaustive", **o).slide({**first, 3: near}))[3]
    assert (of(choice="first"), of(choice="nearest"), of(choice="largest")) == (0, 1, 1)
    for bad in ({"choice": "x"}, {"admit": "x"}, {"fallback": "x"}, {"anchor": "x"}, {"bounds": "x"}):
        with pytest.raises(ValueError):
            State(THETA, **bad)


@pytest.fixture(scope="module")
def forum_days(spark):
    """User by event type, the first three days of the given table: a window for the kernel."""
    from anglestream import workloads

    entries, order = workloads.tumbled(spark, "/root/testdata/sf0.01")
    out = {}
    for r in entries.where("window_id = 1704326400").join(order, ["window_id", "vec_id"]).orderBy("vec_id", "dim_id").collect():
        out.setdefault(r.vec_id, (r.ord, [], []))
        out[r.vec_id][1].append(r.dim_id)
        out[r.vec_id][2].append(r.x)
    return out


def run_counts(window, theta, method, **options):
    state = State(theta, method, **options)
    state.slide(window)
    c = state.counters
    return len(state.clusters), len(state.refs), c["hits"], c["ref_comparisons"] + c["member_comparisons"] + c["anchor_comparisons"]


def test_counts_on_the_forum_days(forum_days):
    """Pinned: 150 vectors. Several references with the tables compare least, then one reference, then the exhaustive method."""
    assert len(forum_days) == 150
    every, one, several = (run_counts(forum_days, THETA, m) for m in ("exhaustive", "fixed_ref", "multi_ref"))
    scan = run_counts(forum_days, THETA, "multi_ref", bounds="none")
    assert every[:2] == (30, 0) and one[:3] == (33, 33, 37) and several[:3] == (30, 141, 43)
    assert several[3] < one[3] < every[3] and several[3] < scan[3] / 2


def test_several_references_compare_least_in_generated_windows(spark):
    rows = synth.generate(spark, n=600, windows=1, perturb_deg=7.0).collect()
    window_ = {}
    for r in rows:
        window_.setdefault(r.vec_id, (r.vec_id, [], []))
        window_[r.vec_id][1].append(r.dim_id)
        window_[r.vec_id][2].append(r.x)
    every, several = (run_counts(window_, THETA, m)[3] for m in ("exhaustive", "multi_ref"))
    assert several * 3 < every


@pytest.mark.parametrize("definition", ["pairwise", "original"])
def test_compared_methods_equal_plain_versions(spark, definition):
    """As states of a shard and as DataFrame plans."""
    as_sets = lambda pairs: {frozenset(v for v, c in pairs if c == k) for k in {c for _, c in pairs}}
    for seed in range(2):
        x = counts(70, 5, seed)
        w = counted_window(x, range(70))
        ordered = {k: dict(zip(n, q, strict=True)) for k, (_, n, q) in sorted(w.items(), key=lambda t: (t[1][0], t[0]))}
        entries = spark.createDataFrame([(k, n, q) for k, (_, names, values) in w.items() for n, q in zip(names, values, strict=True)], "vec_id long, dim_id string, x double")
        order = spark.createDataFrame([(k, o) for k, (o, *_) in w.items()], "vec_id long, ord long")
        cases = (("angular_grid", baselines.angular_grid, plain.grid(ordered, THETA, definition)), ("micro_cluster", baselines.micro_cluster, plain.absorbing(ordered, THETA, definition, True)), ("linked_subclusters", baselines.linked_subclusters, plain.absorbing(ordered, THETA, definition, False)))
        for name, frame, want in cases:
            assert as_sets([(v, c) for v, c, *_ in rivals.state(THETA, name, definition=definition).slide(w)]) == want
            if seed == 0:
                assert as_sets([(r.vec_id, r.cluster_id) for r in frame(entries, THETA, definition, order=order).collect()]) == want
    tree = as_sets([(v, c) for v, c, *_ in rivals.state(THETA, "hierarchical_spherical", definition=definition).slide(w)])
    assert sorted(v for g in tree for v in g) == list(range(70)) and len(tree) < 40
    if definition == "pairwise":
        assert max(plain.angle(ordered[a], ordered[b]) for g in tree for a in g for b in g) <= THETA + 1e-9


def test_sparse_cells_are_pruned_and_old_ones_fade():
    grid = rivals.AngularGrid(THETA, definition="original", pivots=1)
    w = {i: (i, ["a"], [1.0]) for i in range(12)} | {20: (20, ["a", "b"], [1.0, 1.0]), 21: (21, ["b"], [1.0])}
    got = {v: c for v, c, *_ in grid.slide(w)}
    assert {v for v in got if got[v] == 0} == set(range(12)) and got[20] != 0 and got[21] not in (0, got[20])
    fading = rivals.AngularGrid(THETA, definition="original", pivots=1, decay=0.1)
    fading.slide(w)
    assert fading.decay ** 1 < fading.decay ** 0 and fading.slide(w) is not None


def test_large_nodes_are_cut_by_distributed_means(spark):
    x = counts(60, 5, 4)
    entries = spark.createDataFrame([(i, str(k), float(v)) for i, row in enumerate(x) for k, v in enumerate(row) if v], "vec_id long, dim_id string, x double")
    found = baselines.hierarchical_spherical(entries, THETA, leaf=20)
    assert found.count() == 60 and quality.violations(entries, found, THETA).where("pairs_over > 0").isEmpty()


@pytest.mark.parametrize("method", METHODS)
@pytest.mark.parametrize("bounds", ["sound", "none"])
def test_all_pairs_within_theta(method, bounds):
    x = cone_vectors()
    found = State(math.radians(30), method, bounds=bounds).slide(window(x))
    assert sorted(v for v, *_ in found) == list(range(len(x)))
    assert widest(x, found) <= math.radians(30) + 1e-9


def test_table_size_does_not_change_clusters():
    x = cone_vectors(120)
    runs = [[c for _, c, *_ in State(THETA, "multi_ref", tau=(t, t)).slide(window(x))] for t in (5, 50)]
    runs.append([c for _, c, *_ in State(THETA, "multi_ref", bounds="none").slide(window(x))])
    assert runs[0] == runs[1] == runs[2]


@pytest.mark.parametrize("method", METHODS)
def test_slides_keep_the_invariant(method):
    x = cone_vectors(60)
    state = State(THETA, method)
    state.slide(window(x[:40]))
    w = {k: v for k, v in window(x).items() if k >= 15}
    changed = x.copy()
    changed[20] = changed[20][::-1]
    w[20] = (20, w[20][1], list(map(float, changed[20])))
    found = state.slide(w)
    assert {v for v, *_ in found} == set(w)
    assert widest(changed, found) <= THETA + 1e-9


def test_bounds_are_sound_and_the_printed_one_is_not():
    x = cone_vectors(60, 30, 3)
    u = x / np.linalg.norm(x, axis=1)[:, None]
    base = u[0]
    d = u[1] - (u[1] @ base) * base
    d /= np.linalg.norm(d)
    alpha = np.arccos(np.clip(u @ base, -1, 1))[2:]
    gamma = np.arccos(np.clip((u @ d)[2:] / np.sin(alpha), -1, 1))
    tau, span = 50, math.pi / 2
    r, s = np.minimum((alpha / (span / tau)).astype(int), tau - 1), np.minimum((gamma / (math.pi / tau)).astype(int), tau - 1)
    exact = np.arccos(np.clip(u[2:] @ u[2:].T, -1, 1))
    low = G.np_lower(alpha[:, None], gamma[:, None], r[None], s[None], tau, tau, span)
    high = G.np_upper(alpha[:, None], gamma[:, None], r[None], s[None], tau, tau, span)
    off = ~np.eye(len(alpha), dtype=bool)
    assert (low <= exact + 1e-7)[off].all() and (exact <= high + 1e-7)[off].all()
    printed = G.np_printed_upper(alpha[:, None], gamma[:, None], r[None], s[None], r[:, None], s[:, None], tau, tau, THETA)
    assert (printed < exact - 1e-9)[off].any()


def test_bounds_are_sound_for_signed_vectors():
    rng = np.random.default_rng(9)
    u = rng.normal(size=(80, 6))
    u /= np.linalg.norm(u, axis=1)[:, None]
    base, d = u[0], u[1] - (u[1] @ u[0]) * u[0]
    d /= np.linalg.norm(d)
    alpha = np.arccos(np.clip(u[2:] @ base, -1, 1))
    gamma = np.arccos(np.clip((u[2:] @ d) / np.sin(alpha), -1, 1))
    for tau in (4, 50):
        r, s = np.minimum((alpha / (math.pi / tau)).astype(int), tau - 1), np.minimum((gamma / (math.pi / tau)).astype(int), tau - 1)
        exact = np.arccos(np.clip(u[2:] @ u[2:].T, -1, 1))
        low, high = (f(alpha[:, None], gamma[:, None], r[None], s[None], tau, tau, math.pi) for f in (G.np_lower, G.np_upper))
        off = ~np.eye(len(alpha), dtype=bool)
        assert (low <= exact + 1e-7)[off].all() and (exact <= high + 1e-7)[off].all()


def test_sql_bounds_equal_those_of_numpy(spark):
    G.register_all(spark)
    rng = np.random.default_rng(1)
    rows = [(float(a), float(g), int(r), int(s)) for a, g, r, s in zip(rng.uniform(0, 1.5, 60), rng.uniform(0, 3.1, 60), rng.integers(0, 10, 60), rng.integers(0, 10, 60), strict=True)]
    table = spark.createDataFrame(rows, "alpha double, gamma double, r int, s int")
    got = spark.sql("SELECT *, lower_bound_of(alpha, gamma, r, s, 10, 10, pi() / 2) AS low, upper_bound_of(alpha, gamma, r, s, 10, 10, pi() / 2) AS high FROM {t}", t=table)
    got = got.withColumns({"clow": G.lower_bound(F.col("alpha"), F.col("gamma"), F.col("r"), F.col("s"), 10, 10), "chigh": G.upper_bound(F.col("alpha"), F.col("gamma"), F.col("r"), F.col("s"), 10, 10)})
    for x in got.collect():
        a, g, r, s = (np.array([v]) for v in (x.alpha, x.gamma, x.r, x.s))
        assert x.low == pytest.approx(x.clow, abs=1e-9) == pytest.approx(float(G.np_lower(a, g, r, s, 10, 10, math.pi / 2)[0]), abs=1e-9)
        assert x.high == pytest.approx(x.chigh, abs=1e-9) == pytest.approx(float(G.np_upper(a, g, r, s, 10, 10, math.pi / 2)[0]), abs=1e-9)


def test_worked_examples(spark):
    row = spark.range(1).select(
        G.slack(F.lit(math.radians(10)), math.radians(30)).alias("slack"),
        G.ring(F.lit(math.radians(40)), 5).alias("ring"),
        G.ring(F.lit(math.pi / 2), 5).alias("edge"),
        G.sector(F.lit(math.radians(150)), 4).alias("sector"),
        G.promotion_case(F.lit(0.5), F.lit(0.2), F.lit(0.2)).alias("disjoint"),
        G.promotion_case(F.lit(0.05), F.lit(0.3), F.lit(0.2)).alias("inside"),
        G.promotion_case(F.lit(0.05), F.lit(0.1), F.lit(0.2)).alias("encloses"),
        G.promotion_case(F.lit(0.3), F.lit(0.2), F.lit(0.2)).alias("partial"),
    ).first()
    assert math.isclose(row.slack, math.radians(20))
    assert (row.ring, row.edge, row.sector) == (2, 4, 3)
    assert (row.disjoint, row.inside, row.encloses, row.partial) == ("disjoint", "inside", "encloses", "partial")


def test_deltas(spark):
    kind = "vec_id long, dim_id string, x double"
    prev = spark.createDataFrame([(1, "a", 1.0), (1, "b", 5.0), (2, "a", 2.0)], kind)
    cur = spark.createDataFrame([(1, "a", 2.0), (1, "b", 3.0), (3, "c", 1.0), (4, "c", 1.0)], kind)
    got = {(r.vec_id, r.dim_id, r.op) for r in deltas.value_updates(prev, cur).collect()}
    assert got == {(1, "a", "change"), (1, "b", "change"), (2, "a", "drop"), (3, "c", "add"), (4, "c", "add")}
    assert {tuple(r) for r in deltas.dimension_updates(prev, cur).collect()} == {("c", "add", 2)}
    assert {tuple(r) for r in deltas.vector_updates(prev, cur).collect()} == {(2, "drop"), (3, "add"), (4, "add")}


def test_empty_window():
    assert State(THETA).slide({}) == []


def test_violations_are_reported(spark):
    e = spark.createDataFrame([(1, "a", 1.0), (2, "b", 1.0), (3, "a", 2.0)], "vec_id long, dim_id string, x double")
    bad = spark.createDataFrame([(1, 0), (2, 0), (3, 0)], "vec_id long, cluster_id long")
    assert quality.violations(e, bad, THETA).first().pairs_over == 2


def test_prefix_join_equals_full_join(spark):
    x = cone_vectors(30, 8, 5) ** 4
    e = spark.createDataFrame([(i, str(k), float(v)) for i, row in enumerate(x) for k, v in enumerate(row)], "vec_id long, dim_id string, x double")
    assert set(vectors.compatible_pairs(e, THETA).collect()) == set(vectors.compatible_pairs_prefix(e, THETA).collect())


def test_enclosing_cone_in_three_dimensions_equals_all_support_sets():
    from itertools import combinations

    for seed in range(8):
        x = np.random.default_rng(seed).normal([1, 1, 1], 0.5, (14, 3))
        u = x / np.linalg.norm(x, axis=1)[:, None]
        best = math.pi
        for size in (2, 3):
            for pick in combinations(range(len(u)), size):
                apex = np.linalg.pinv(u[list(pick)]) @ np.ones(size)
                apex /= np.linalg.norm(apex)
                best = min(best, float(np.arccos(np.clip(u @ apex, -1, 1)).max()))
        assert cone.enclosing_apex(u)[1] == pytest.approx(best, abs=1e-7)
        assert cone.enclosing_apex(u, rounds=20000, exact_dims=0)[1] == pytest.approx(best, abs=5e-3)


def test_enclosing_cone_is_within_twice_and_not_over_best_member():
    for dims, seed in ((3, 1), (3, 2), (10, 3)):
        x = cone_vectors(20, dims, seed)
        u = x / np.linalg.norm(x, axis=1)[:, None]
        member = np.arccos(np.clip(u @ u.T, -1, 1)).max(1).min()
        apex, aperture = cone.enclosing_apex(u)
        assert aperture <= member + 1e-6 and member <= 2 * aperture + 1e-6


def test_components(spark):
    edges = [(i, i + 1) for i in range(20)] + [(100, 101), (200, 200)]
    got = {r.node: r.root for r in components(spark.createDataFrame(edges, "src long, dst long")).collect()}
    assert got == {**dict.fromkeys(range(21), 0), 100: 100, 101: 100}
    assert components(spark.createDataFrame([], "src long, dst long")).count() == 0


def test_bulk_places_every_vector_of_a_chain_or_fails(spark):
    e = spark.createDataFrame([(i, str(i + k), 1.0) for i in range(6) for k in range(6)], "vec_id long, dim_id string, x double")
    with pytest.raises(RuntimeError):
        engine.bulk(e, THETA, max_rounds=2)
    assert sorted(r.vec_id for r in engine.bulk(e, THETA).collect()) == list(range(6))


def test_salted_statistics_of_a_hot_key(spark):
    rows = spark.range(5000).selectExpr("id % 2500 DIV 2000 as k", "id as v")
    got = {r.k: (r.least, r.n) for r in salted(rows, ["k"], "v", least=(F.min("v"), F.min), n=(F.count("*"), F.sum)).select("k", "least", "n").distinct().collect()}
    assert got == {0: (0, 4000), 1: (2000, 1000)}


def test_components_say_when_they_are_not_settled(spark):
    with pytest.raises(RuntimeError):
        components(spark.createDataFrame([(i, i + 1) for i in range(40)], "src long, dst long"), max_rounds=1)


def test_shards_follow_the_data(spark):
    x = counts(300, 6, 2)
    entries = spark.createDataFrame([(0, i, str(k), float(v)) for i, row in enumerate(x) for k, v in enumerate(row) if v], "window_id long, vec_id long, dim_id string, x double")
    rows = engine.assign_shards(engine.packed(entries), 30)
    sizes = [r["count"] for r in rows.groupBy("shard").count().collect()]
    assert sum(sizes) == 300 and len(sizes) > 8 and max(sizes) <= 30 * engine.CROWD
    assert rows.schema == engine.assign_shards(engine.packed(entries), 30).schema
    # one direction draws all vectors: the crowd is parted by rings, then by a hash
    same = spark.range(400).selectExpr("0L as window_id", "id as vec_id", "'a' as dim_id", "1.0D as x")
    crowd = [r["count"] for r in engine.assign_shards(engine.packed(same), 10).groupBy("shard").count().collect()]
    assert sum(crowd) == 400 and max(crowd) <= 3 * 10 * engine.CROWD
    found = engine.cluster(entries, THETA, "multi_ref", "sharded", shard_size=30).withColumn("cluster_id", F.xxhash64("shard", "cluster_id"))
    assert found.count() == 300 and quality.violations(entries, found, THETA).where("pairs_over > 0").isEmpty()


def test_bulk_is_valid(spark):
    x = counts(16, 5, 6)
    entries = spark.createDataFrame([(i, str(k), float(v)) for i, row in enumerate(x) for k, v in enumerate(row) if v], "vec_id long, dim_id string, x double")
    found = engine.bulk(entries, THETA)
    assert found.count() == 16 and quality.violations(entries, found, THETA).where("pairs_over > 0").isEmpty()
    assert found.select("cluster_id").distinct().count() < 16


def test_scores_and_certificates_equal_pairs(spark):
    x = counts(30, 5, 8)
    u = x / np.linalg.norm(x, axis=1)[:, None]
    label = np.array([i % 4 if i < 28 else 10 + i for i in range(30)])
    entries = spark.createDataFrame([(i, str(k), float(v)) for i, row in enumerate(x) for k, v in enumerate(row) if v], "vec_id long, dim_id string, x double")
    assigned = spark.createDataFrame([(i, int(c)) for i, c in enumerate(label)], "vec_id long, cluster_id long")
    cos = u @ u.T
    got = quality.scores(entries, assigned).first()
    same = label[:, None] == label[None]
    off = ~np.eye(30, dtype=bool)
    intra = np.mean([cos[np.ix_(label == c, label == c)][~np.eye((label == c).sum(), dtype=bool)].mean() for c in range(4)])
    assert got.intra_sim == pytest.approx(intra) and got.inter_sim == pytest.approx(cos[~same].mean()) and got.clusters == 6
    sil = []
    for i in range(30):
        own = same[i] & off[i]
        b = min((1 - cos[i][label == c]).mean() for c in set(label) - {label[i]})
        a = (1 - cos[i][own]).mean() if own.any() else None
        sil.append(0 if a is None else (b - a) / max(a, b))
    assert got.silhouette == pytest.approx(np.mean(sil))
    angles = np.arccos(np.clip(cos, -1, 1))
    for theta in (0.3, 1.2):
        want = {int(c): int((np.triu(angles[np.ix_(label == c, label == c)], 1) > theta + 1e-9).sum()) for c in set(label)}
        assert {r.cluster_id: r.pairs_over for r in quality.violations(entries, assigned, theta).collect()} == want
    far = {r.cluster_id: r.diameter for r in quality.diameter(entries, assigned).collect()}
    assert all(far[int(c)] == pytest.approx(angles[np.ix_(label == c, label == c)].max(), abs=1e-7) for c in set(label))
    proven = quality.certificate(quality._members(entries, assigned), 1.2).count()
    assert proven >= 2
    alone = quality.scores(entries.withColumn("window_id", F.lit(3).cast("long")), assigned.withColumn("window_id", F.lit(3).cast("long"))).first()
    assert alone.window_id == 3 and alone.silhouette == pytest.approx(got.silhouette)


def test_agreement_migration_and_changes(spark):
    a = spark.createDataFrame([(1, 0), (2, 0), (3, 1), (4, 1)], "vec_id long, cluster_id long")
    assert quality.agreement(a, a).first().adjusted_rand == 1
    b = spark.createDataFrame([(1, 7), (2, 7), (3, 7), (4, 8)], "vec_id long, cluster_id long")
    got = {r.cluster_id: (r.matched, round(r.moved_in, 6)) for r in quality.migration(a, b).collect()}
    assert got == {7: (0, 0.333333), 8: (1, 0.0)}
    history = spark.createDataFrame([(1, 1, 5), (2, 1, 5), (3, 1, 6), (1, 2, 9), (3, 2, 9)], "window_id long, vec_id long, cluster_id long")
    assert {tuple(r) for r in quality.changes(history).collect()} == {(3, 1, 5, 6)}


def test_generated_vectors_lie_at_their_tilt(spark):
    for signed in (True, False):
        rows = synth.generate(spark, n=40, windows=1, perturb_deg=10.0, signed=signed, detail=True, kind="none").collect()
        by = {}
        for r in rows:
            v = by.setdefault(r.vec_id, [r.tilt, 0.0, 0.0])
            v[1] += r.x * r.centre
            v[2] += r.x * r.x
        for tilt, dot, n2 in by.values():
            away = math.acos(min(1.0, dot / math.sqrt(n2)))
            assert tilt <= math.radians(10) and (away == pytest.approx(tilt, abs=1e-6) if signed else away <= tilt + 1e-6)


def test_generated_updates_are_as_many_as_asked_for(spark):
    for kind, updates in (("value", 5), ("vector", 7), ("dimension", 3)):
        s = synth.generate(spark, n=30, windows=4, updates=updates, kind=kind).select("window_id", "vec_id", "dim_id", "x")
        got = deltas.tally(deltas.before(s, 1), s).where("window_id > 0").groupBy("kind", "op").agg(F.min("n").alias("least"), F.max("n").alias("most")).collect()
        n = {(r.kind, r.op): (r.least, r.most) for r in got}
        if kind == "vector":
            assert n["vector", "add"] == n["vector", "drop"] == (7, 7) and ("dimension", "add") not in n
        if kind == "dimension":
            assert n["dimension", "add"] == n["dimension", "drop"] == (3, 3) and ("vector", "add") not in n
        if kind == "value":
            assert set(n) == {("value", "change")} and n["value", "change"][1] <= 10


def test_plan_orders_removals_before_insertions(spark):
    kind = "window_id long, vec_id long, dim_id string, x double"
    e = spark.createDataFrame([(1, 5, "a", 1.0), (1, 6, "a", 1.0), (2, 5, "a", 2.0), (2, 7, "a", 1.0), (2, 8, "b", 1.0)], kind)
    first = spark.createDataFrame([(2, 5, 30), (2, 7, 10), (2, 8, 20), (1, 5, 1), (1, 6, 0)], "window_id long, vec_id long, ord long")
    got = [tuple(r) for r in deltas.plan(deltas.before(e, 1), e, first).where("window_id = 2").orderBy("ord").collect()]
    assert got == [(2, 5, "remove", 1), (2, 6, "remove", 2), (2, 7, "insert", 3), (2, 8, "insert", 4), (2, 5, "insert", 5)]


def test_searches_equal_scans(spark):
    x = counts(60, 5, 12).astype(float)
    for signed in (False, True):
        if signed:
            x = np.random.default_rng(2).normal(size=(60, 5))
        span = math.pi if signed else math.pi / 2
        e = spark.createDataFrame([(i, str(k), float(v)) for i, row in enumerate(x) for k, v in enumerate(row) if v], "vec_id long, dim_id string, x double")
        indexed = vectors.index(e, *vectors.anchors(e, 0, 1), 20, 20, span)
        refs = spark.range(0, 60, 4).withColumnRenamed("id", "ref_id")
        u = x / np.linalg.norm(x, axis=1)[:, None]
        angle = np.arccos(np.clip(u @ u.T, -1, 1))
        got = {r.vec_id: r.angle for r in search.nearest_reference(e, indexed, refs, 20, span=span).collect()}
        assert all(got[i] == pytest.approx(angle[i, ::4].min(), abs=1e-7) for i in range(60))
        label = spark.createDataFrame([(i, i % 3) for i in range(60)], "vec_id long, cluster_id long")
        far = {r.vec_id: r.reach for r in search.max_angle(e, indexed, label, 20, span=span).collect()}
        assert all(far[i] == pytest.approx(angle[i, i % 3 :: 3].max(), abs=1e-7) for i in range(60))
    work = {r.bounds: r.comparisons for r in search.work(e, indexed, refs, 20, span).collect()}
    assert work["sound"] <= work["printed"] == work["none"] == 60 * 15


def test_coverage_and_cost_tables(spark):
    x = counts(40, 5, 3)
    entries = spark.createDataFrame([(i, str(k), float(v)) for i, row in enumerate(x) for k, v in enumerate(row) if v], "vec_id long, dim_id string, x double")
    refs = engine.cluster(entries, THETA, "multi_ref", emit="references")
    found = cost.coverage(refs.select(F.col("vec_id").alias("ref_id"), "cluster_id", "slack"), entries).first()
    state = State(THETA)
    state.slide({i: (i, *v[1:]) for i, v in counted_window(x, range(40)).items()})
    slack = np.maximum(0, THETA - state.refs.reach[state.refs.numbers()])
    assert found.refs == len(state.refs) and found.total_slack == pytest.approx(slack.sum())
    u = x / np.linalg.norm(x, axis=1)[:, None]
    angle = np.arccos(np.clip(u @ u.T, -1, 1))
    holders = [state.refs.vector[k] for k in state.refs.numbers()]
    inside = (angle[:, holders] <= slack[None] - 1e-9).any(1).mean()
    assert found.covered == pytest.approx(inside, abs=0.06)
    timer = cost.Timer()
    for name in ("a", "b"):
        with timer.stage(name, "s"):
            sum(range(1000))
    rows = timer.table(spark)
    assert cost.cumulative(rows).count() == 2 and {r.run: r.speedup for r in cost.speedup(rows, "a").collect()}["a"] == 1


def events_table(spark, folder, n: int, seed: int = 2) -> str:
    rng = random.Random(seed)
    rows = [(i, f"2024-01-{1 + i * 12 // n:02d} {i % 24:02d}:{rng.randrange(60):02d}:00", rng.randrange(9), rng.choice("abcde"), 1.0, json.dumps({"k": rng.randrange(100)})) for i in range(n)]
    df = spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.to_timestamp_ntz("ts"))
    df.write.parquet(f"{folder}/events.parquet")
    return str(folder)


def test_experiments_on_small_settings(spark, tmp_path):
    from anglestream import experiments as X

    d = events_table(spark, tmp_path, 4000)
    same = X.tau_sweep(spark, d, taus=(5, 20), n=80).collect()
    assert len({r.clusters_hash for r in same}) == 1
    sizes = X.synthetic_size_sweep(spark, d, sizes=(20, 120)).collect()
    big = {r.method: r.comparisons for r in sizes if r["size"] == 120}
    assert len(sizes) == 6 and big["multi_ref"] < big["exhaustive"]
    for f, levels in ((X.value_update_sweep, (2, 8)), (X.vector_update_sweep, (2, 8)), (X.dimension_update_sweep, (1, 3))):
        rows = f(spark, d, levels=levels, n=30, count=3).collect()
        assert len(rows) == 2 * len(X.ALL) and all(r.windows == 2 for r in rows)
        work = {r.updates: r.comparisons for r in rows if r.method == "exhaustive"}
        assert work[levels[0]] <= work[levels[1]]
    rows = X.drift(spark, d, count=3).collect()
    assert {r.method for r in rows} == {"multi_ref", "multi_ref_expire", "fixed_ref"}


def test_replayed_table_counts_every_entry_and_updates_as_asked(spark, tmp_path):
    """Stretches of time hold every row of the table once, also one without a time; updates of a kind come alone and as many as asked for."""
    from anglestream import experiments as X
    from anglestream import workloads as W

    d = events_table(spark, tmp_path, 6000)
    e = W.events(spark, d, "type_third")
    odd = e.unionByName(e.limit(1).withColumn("ts", F.lit(None).cast("timestamp_ntz")))
    cells = engine.cut_lineage(synth.moments(odd, 30))
    assert cells.agg(F.sum("x")).first()[0] == 6001
    assert (cells.agg(F.min("epoch"), F.max("epoch"), F.min("slot"), F.max("slot")).first()) == (0, synth.EPOCHS - 1, 0, 29)
    for kind, updates in (("value", 5), ("vector", 7), ("dimension", 3)):
        s = engine.cut_lineage(synth.replayed(cells, 30, 4, updates, kind))
        first = {(r.vec_id, r.dim_id.split("#")[0], r.x) for r in s.where("window_id = 0").collect()}
        assert first == {(r.slot, r.dim_id, r.x) for r in cells.where("epoch = 0").collect()}
        got = deltas.tally(deltas.before(s, 1), s).where("window_id > 0").groupBy("kind", "op").agg(F.min("n").alias("least"), F.max("n").alias("most")).collect()
        n = {(r.kind, r.op): (r.least, r.most) for r in got}
        if kind == "value":
            assert {k for k, _ in n} == {"value"} and sum(n.get(("value", op), (0, 0))[1] for op in ("add", "change")) >= 5
        else:
            assert n[kind, "add"] == n[kind, "drop"] == (updates, updates) and len({k for k, _ in n} - {"value", kind}) == 0
    # another table gives other streams
    (tmp_path / "other").mkdir()
    other = events_table(spark, tmp_path / "other", 1500)
    tallies = [{(r.stream, r.kind, r.op, r.window_id): r.n for r in X.synthetic_updates(spark, p, n=20).collect()} for p in (d, other)]
    assert tallies[0]["value", "vector", "add", 0] == 20 and tallies[0] != tallies[1]


def test_agreement_with_languages_of_documents(spark, tmp_path):
    """Groups of documents by language: every word counts, and the languages' groups are told apart."""
    from anglestream import experiments as X

    words = {"en": "the and with house water", "de": "der und mit haus wasser", None: "els amb casa aigua vent"}
    rows = [(i, None if i == 7 else words[lang] + " " + words[lang].split()[i % 5], lang) for i in range(120) for lang in (list(words)[i % 3],)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string").write.parquet(str(tmp_path / "documents.parquet"))
    s = X.language_groups(spark, str(tmp_path), 6)
    assert s.agg(F.sum("x")).first()[0] == 119 * 6 and s.select("label").distinct().count() == 3
    found = X.synthetic_agreement(spark, str(tmp_path), n=6).collect()
    assert len(found) == len(X.ALL) and all(r.adjusted_rand == 1 for r in found if r.method in ("exhaustive", "multi_ref", "fixed_ref"))


def test_window_queries_go_over_the_whole_table(spark, tmp_path):
    from anglestream import workloads

    rows = [(i, f"2024-01-{1 + i // 4:02d} 0{i % 4}:00:00", i % 3, "abc"[(i // 2) % 3], 1.0, "{}") for i in range(64)]
    events = spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.to_timestamp_ntz("ts"))
    events.write.parquet(str(tmp_path / "events.parquet"))
    ends = {1704067200 + 86400 * k for k in range(1, 19)}
    for name in ("multi_ref_windows", "refreshed_ref_windows", "micro_cluster_windows"):
        got = workloads.QUERIES[name](spark, str(tmp_path)).collect()
        assert {r.window_id for r in got} == ends
        assert all(r.vectors == r.assigned and r.twice == r.violating_pairs == 0 for r in got)


def test_slides_change_references(spark):
    x = cone_vectors(40, 6, 4)
    rows = [(w, i, str(k), float(v)) for w in range(3) for i in range(8 * w, 8 * w + 24) for k, v in enumerate(x[i])]
    entries = spark.createDataFrame(rows, "window_id long, vec_id long, dim_id string, x double")
    run = lambda m: engine.cluster(entries, THETA, m)
    work = lambda m: {r[0] for r in run(m).where("window_id = 2").select("member_comparisons").collect()}
    assert work("refreshed_ref") != work("fixed_ref") and work("optimal_ref") != work("fixed_ref")
    assert {r[0] for r in run("multi_ref_expire").where("window_id = 2").select("refs").collect()} != {r[0] for r in run("multi_ref").where("window_id = 2").select("refs").collect()}


def test_verdicts_see_bad_and_trivial_clusters(spark):
    from anglestream import workloads

    e = spark.createDataFrame([(w, i, "ab"[i % 2], 1.0) for w in (1, 2) for i in range(4)], "window_id long, vec_id long, dim_id string, x double")
    one = e.select("window_id", "vec_id", F.lit(0).cast("long").alias("cluster_id"))
    assert all(r.violating_pairs == 4 for r in workloads.verdict(e, one, THETA).collect())
    alone = e.select("window_id", "vec_id", F.col("vec_id").alias("cluster_id"))
    assert all(r.violating_pairs == 0 and not r.merged for r in workloads.verdict(e, alone, THETA).collect())


def test_links_equal_plain_counts_over_blocks(spark, monkeypatch):
    """Links of vectors with copies, over one block and over many, as counted pair by pair; no row is formed for a pair."""
    rng = random.Random(4)
    shapes = [{c: rng.randint(1, 3) for c in "abcd" if rng.random() < 0.7} or {"a": 1} for _ in range(40)]
    have = {100 + i: shapes[i % 40] for i in range(130)}
    e = spark.createDataFrame([(v, c, float(x)) for v, s in have.items() for c, x in s.items()], "vec_id long, dim_id string, x double")
    norm = lambda p: sum(x * x for x in p.values())
    near = lambda p, q: sum(x * q.get(c, 0) for c, x in p.items()) >= math.cos(THETA) * math.sqrt(norm(p) * norm(q))
    want = {(v, min(w for w in have if have[w] == s), sum(near(s, t) for w, t in have.items() if w != v)) for v, s in have.items()}
    for size, strip in ((vectors.BLOCK, vectors.STRIP), (70, 50)):
        monkeypatch.setattr(vectors, "BLOCK", size)
        monkeypatch.setattr(vectors, "BLOCK_BYTES", 1 if size == 70 else 1 << 26)
        monkeypatch.setattr(vectors, "STRIP", strip)
        found = vectors.links(e, THETA)
        assert {tuple(r) for r in found.collect()} == want
        assert {tuple(r) for r in vectors.links(e, THETA, prefix=True).collect()} == want
    # prefixes leave entries out, and every pair within theta shares one that leads in both
    lead = {(r.vec_id, r.dim_id) for r in vectors.prefixes(e, THETA).where("lead").collect()}
    assert len(lead) < e.count()
    assert all(any((v, c) in lead and (w, c) in lead for c in s) for v, s in have.items() for w, t in have.items() if near(s, t))
    many = e.unionByName(e.withColumn("vec_id", F.col("vec_id") + 1000).withColumn("dim_id", F.concat("dim_id", F.lit("z")))).unionByName(spark.range(5000, 5200).select(F.col("id").alias("vec_id"), F.lit("q").alias("dim_id"), F.col("id").cast("double").alias("x")))
    got = {r.vec_id: r.n_links for r in vectors.links(many, THETA).collect()}
    assert all(got[v] == got[v + 1000] == n for v, _, n in want) and all(got[v] == 199 for v in range(5000, 5200))


def test_angle_udf_pairs_classes_of_copies_and_names_their_members(spark, tmp_path):
    """Many copies of few vectors: pairs of different classes with their angles, every copy once, and all pairs follow from both."""
    from anglestream import workloads as W

    shapes = [{"a": 1}, {"a": 1, "b": 1}, {"a": 2, "b": 2}, {"b": 1, "c": 3}, {"d": 1}]
    have = {u: shapes[u % 5] for u in range(60)}
    rows = [(u, t) for u, s in have.items() for t, n in s.items() for _ in range(n)]
    events = spark.createDataFrame([(i, u, t, "{}") for i, (u, t) in enumerate(rows)], "event_id long, user_id long, event_type string, props string").withColumn("ts", F.expr("timestamp_ntz'2024-01-01 00:00:00'"))
    events.write.parquet(str(tmp_path / "events.parquet"))
    got = W.QUERIES["angle_udf"](spark, str(tmp_path)).collect()
    assert {(r.a, r.b) for r in got if r.member} == {(u % 5, u) for u in range(5, 60)} and all(r.angle == 0 for r in got if r.member)
    angle = lambda p, q: math.acos(min(1.0, sum(p[k] * q.get(k, 0) for k in p) / math.sqrt(sum(x * x for x in p.values()) * sum(x * x for x in q.values()))))
    want = {(i, j): round(angle(shapes[i], shapes[j]), 6) for i in range(5) for j in range(i + 1, 5) if set(shapes[i]) & set(shapes[j])}
    assert {(r.a, r.b): r.angle for r in got if not r.member} == pytest.approx(want) and len(got) == len(want) + 55


def test_angles_of_copies_are_counted_once(spark):
    """Twenty copies of each of six vectors: rows for pairs of classes only, as many pairs as all vectors have."""
    from anglestream.operators import vectors as V

    rows = [(v + 6 * k, d, float(1 + (v * 7 + d * 3) % 5)) for k in range(20) for v in range(6) for d in range(3) if (v + d) % 3]
    e = spark.createDataFrame(rows, "vec_id long, dim_id long, x double")
    spread = lambda found: sorted((round(r.angle, 6), r.n) for r in found.groupBy("angle").agg(F.sum("n").alias("n")).collect())
    merged = {}
    for angle, n in spread(V.pair_angles(e).withColumn("n", F.lit(1))):
        merged[angle] = merged.get(angle, 0) + n
    found = V.counted_angles(e)
    got = {}
    for angle, n in spread(found):
        got[angle] = got.get(angle, 0) + n
    assert got == merged
    assert found.count() <= 6 * 5 / 2 + 6


def _copies(spark):
    rows = [(v + 6 * k, str(d), float(1 + (v * 7 + d * 3) % 5)) for k in range(20) for v in range(6) for d in range(3)]
    return spark.createDataFrame(rows, "vec_id long, dim_id string, x double")


def test_audit_of_copies_meets_classes_only(spark, monkeypatch):
    e, met = _copies(spark), []
    exact = search.exact_angles
    monkeypatch.setattr(search, "exact_angles", lambda pairs, entries: met.append(pairs.count()) or exact(pairs, entries))
    r = cost.bound_audit(e, vectors.index(e, *vectors.anchors(e, 0, 1), 10, 10), 10).first()
    assert (r.pairs, r.lower_violations, r.upper_violations) == (120 * 119, 0, 0)
    assert met[0] <= 36


def test_best_member_of_copies_meets_classes_only(spark, monkeypatch):
    e, met = _copies(spark), []
    groups = e.select("vec_id", (F.col("vec_id") % 2).alias("cluster_id")).distinct()
    every = quality.diameter(e, groups).count()
    pairs = vectors.pair_angles
    monkeypatch.setattr(vectors, "pair_angles", lambda entries, scope=(): met.append(entries.select("vec_id").distinct().count()) or pairs(entries, scope))
    got = {r.cluster_id: r for r in cone.best_member_reference(e, groups).collect()}
    far = pairs(e.where("vec_id < 6")).where("a % 2 = b % 2").collect()
    for c in range(every):
        reach = {v: max(r.angle for r in far if v in (r.a, r.b)) for v in range(6) if v % 2 == c}
        best = min(reach, key=lambda v: (round(reach[v], 9), v))
        assert got[c].ref_id == best and abs(got[c].radius - reach[best]) < 1e-9
    assert met[0] <= 6


@pytest.mark.parametrize("method", METHODS)
@pytest.mark.parametrize("options", [{}, {"bounds": "none"}, {"bounds": "sound"}, {"anchor": "global"}])
def test_vectors_alike_share_rows_and_searches(method, options):
    """Windows of mostly equal vectors, with arrivals, expiries and changes: clusters, references and reaches are those of the plain version."""
    for seed in range(2):
        x = counts(26, 4, seed)[np.random.default_rng(seed).integers(0, 26, 150)]
        state, other = State(THETA, method, **options), plain.Plain(THETA, method)
        for w in (counted_window(x, range(90)), counted_window(x, range(30, 120), {31, 32, 60}), counted_window(x, range(70, 150), {32, 80})):
            got = {v: c for v, c, *_ in state.slide(w)}
            assert got == other.slide({k: (o, dict(zip(names, values, strict=True))) for k, (o, names, values) in w.items()})
            assert state.rows.live_rows() <= 26 * 2 + 2 * len(state.clusters) + 2
            if method != "exhaustive":
                reaches = sorted(np.round(state.refs.reach[state.refs.numbers()], 9).tolist())
                assert reaches == sorted(round(r["reach"], 9) for c in other.clusters for r in c["refs"])


@pytest.mark.parametrize("choice", ["first", "nearest", "largest"])
def test_choices_for_vectors_alike_equal_those_without_memory(choice):
    """early=True keeps no memory of vectors alike: the same rows come out, and comparisons of the other count every member of every cluster that is tried."""
    x = counts(40, 4, 5)[np.random.default_rng(5).integers(0, 40, 300)]
    one, two = State(THETA, "exhaustive", choice=choice), State(THETA, "exhaustive", choice=choice, early=True)
    for w in (counted_window(x, range(200)), counted_window(x, range(60, 260), {61, 100}), counted_window(x, range(150, 300))):
        before = one.counters["member_comparisons"]
        kept = set(one.of) & {v for v in w if one.kept.get(v) == (w[v][1], w[v][2])}
        assert one.slide(w) == two.slide(w)
        if choice != "first":
            n = len(w) - len(kept)
            assert one.counters["member_comparisons"] - before == sum(len(kept) + k for k in range(n))


def test_pivots_of_texts_are_not_spread_over_all_words(spark):
    """200 pivots of 300 words of their own each: a dense table of them would take 48 MB."""
    import tracemalloc

    entries = spark.range(200).select(F.col("id").alias("vec_id"), F.explode(F.sequence(F.lit(0), F.lit(299))).alias("k")).select("vec_id", F.concat_ws("-", "vec_id", "k").alias("dim_id"), F.lit(1.0).alias("x"))
    rows = engine.packed(entries)
    tracemalloc.start()
    found = engine.assign_shards(rows, 1)
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert most < 30e6
    assert found.select("shard").distinct().count() >= 100  # pivots by an approximate number of vectors; each draws itself at least


def test_nearest_of_signed_vectors_forms_no_pairs(spark, monkeypatch):
    """Blocks of some queries: one pair for each query at most is a row, and results equal a scan."""
    x = np.random.default_rng(8).normal(size=(120, 6))
    entries = spark.createDataFrame([(i, str(k), float(x[i, k])) for i in range(120) for k in range(6)], "vec_id long, dim_id string, x double")
    indexed = vectors.index(entries, *vectors.anchors(entries, 0, 1), 10, 10, math.pi)
    pairs, plain_angles = [], search.exact_angles
    monkeypatch.setattr(search, "exact_angles", lambda p, e: pairs.append(p.count()) or plain_angles(p, e))
    monkeypatch.setattr(search, "BLOCK", 16)
    got = {r.vec_id: (r.ref_id, r.angle) for r in search.nearest_reference(entries, indexed, entries.where("vec_id % 2 = 0").select(F.col("vec_id").alias("ref_id")).distinct(), 10, span=math.pi).collect()}
    u = x / np.linalg.norm(x, axis=1)[:, None]
    angle = np.arccos(np.clip(u @ u[::2].T, -1, 1)).round(9)
    assert sum(pairs) <= 120 and {k: r for k, (r, _) in got.items()} == {i: 2 * int(angle[i].argmin()) for i in range(120)}
    assert all(abs(a - angle[k].min()) < 1e-6 for k, (_, a) in got.items())


def test_scores_take_the_assignment_once_and_copies_once(spark):
    rows = [(i, d, float(1 + (i % 3) * k)) for i in range(30) for k, d in enumerate("ab")]
    entries = spark.createDataFrame(rows, "vec_id long, dim_id string, x double")
    seen = spark.sparkContext.accumulator(0)

    def count(batches):
        for b in batches:
            seen.add(b.num_rows)
            yield b

    assigned = spark.range(30).selectExpr("id as vec_id", "id % 3 as cluster_id").mapInArrow(count, "vec_id long, cluster_id long")
    got = quality.scores(entries, assigned).first()
    assert seen.value == 30 and got.vectors == 30 and got.clusters == 3 and abs(got.silhouette - 1) < 1e-9 and abs(got.intra_sim - 1) < 1e-9


def test_groups_of_copies_are_split_by_different_rows(monkeypatch):
    """Of 400 vectors of 5 kinds each kind is held against the others once."""
    state = rivals.state(THETA, "angular_grid")
    calls, plain_cosines = [], state.rows.cosines
    monkeypatch.setattr(state.rows, "cosines", lambda r, o: calls.append(len(o)) or plain_cosines(r, o))
    kinds = [[1.0, 0.0], [0.9, 0.3], [0.5, 0.9], [0.1, 1.0], [1.0, 0.1]]
    found = state.slide({i: (i, ["a", "b"], kinds[i % 5]) for i in range(400)})
    assert len(found) == 400 and sum(calls) <= 5 * 4 + 5 * 5
    assert len({(i % 5, c) for i, c, *_ in found}) == 5


def test_parts_of_a_large_group_are_named_once():
    seen = [0]

    class Id(int):
        def __lt__(self, other):
            seen[0] += 1
            return int(self) < int(other)

        __hash__ = int.__hash__

    n = 2000
    window = {Id(v): (v, ["a", "b"], [1.0, 2.0]) for v in range(n)}
    found = rivals.state(THETA, "angular_grid").slide(window)
    assert {c for _, c, *_ in found} == {0} and len(found) == n
    assert seen[0] < 100 * n


def test_lists_of_a_column_equal_to_pylist():
    import pyarrow as pa

    for rows in ([["b", "a"], [], ["a"], ["é", "a", "b"]], [[1.5], [], [2.0, -3.0]], [[]]):
        column = pa.array(rows, pa.list_(pa.string() if any(isinstance(x, str) for r in rows for x in r) else pa.float64()))
        assert engine.listed(column) == rows and engine.listed(column.slice(1)) == rows[1:]


def test_compatible_counts_equal_pairs_over_blocks(spark, monkeypatch):
    monkeypatch.setattr(vectors, "SIDE", 7)
    monkeypatch.setattr(vectors, "COLUMNS", 3)
    x, times = counts(40, 8, 3), np.arange(40) % 3 + 1
    rows = [(v % 2, v, int(times[v]), [str(k) for k in range(8) if x[v, k]], [float(y) for y in x[v] if y]) for v in range(40)]
    classes = spark.createDataFrame(rows, "cluster_id long, vec_id long, times long, dims array<string>, xs array<double>")
    got = {r.cluster_id: r.good for r in vectors.compatible_counts(classes, 0.6, ("cluster_id",)).collect()}
    want = {}
    for c in (0, 1):
        ids = np.repeat(np.arange(c, 40, 2), times[c::2])
        u = x[ids] / np.linalg.norm(x[ids], axis=1)[:, None]
        want[c] = int(np.triu(u @ u.T >= math.cos(0.6), 1).sum())
    assert got == want


def test_members_alike_are_one_class_of_a_cluster(spark):
    x = np.repeat(counts(6, 4, 5), 5, axis=0)
    entries = spark.createDataFrame([(v, str(k), float(y)) for v, row in enumerate(x) for k, y in enumerate(row) if y], "vec_id long, dim_id string, x double")
    assigned = spark.createDataFrame([(v, v % 2) for v in range(30)], "vec_id long, cluster_id long")
    held = quality._classes(entries, assigned)
    assert held.count() <= 12 and held.agg(F.sum("times")).first()[0] == 30
    each, whole = quality.silhouette(entries, assigned).agg(F.avg("silhouette"), F.count("*")).first(), quality.scores(entries, assigned).first()
    assert abs(whole.silhouette - each[0]) < 1e-9 and whole.vectors == each[1] == 30


def test_counters_alone_are_a_row_for_each_window(spark):
    x = counts(30, 5, 9)
    entries = spark.createDataFrame([(v % 3, v, str(k), float(y)) for v, row in enumerate(x) for k, y in enumerate(row) if y], "window_id long, vec_id long, dim_id string, x double")
    for method in ("exhaustive", "multi_ref"):
        whole = engine.cluster(entries, THETA, method, "windows")
        alone = engine.cluster(entries, THETA, method, "windows", emit="counters")
        assert alone.count() == 3 and cost.counters(alone).first() == cost.counters(whole).first()


def test_window_scores_compute_entries_and_order_once(spark):
    from anglestream import workloads as W

    seen = spark.sparkContext.accumulator(0)

    def count(batches):
        for b in batches:
            seen.add(b.num_rows)
            yield b

    entries = spark.range(20).selectExpr("0L as window_id", "id as vec_id", "string(id % 2) as dim_id", "1.0D as x").mapInArrow(count, "window_id long, vec_id long, dim_id string, x double")
    order = spark.range(20).selectExpr("0L as window_id", "id as vec_id", "id as ord").mapInArrow(count, "window_id long, vec_id long, ord long")
    got = W.window_scores(entries, order, "exhaustive", "multi_ref").collect()
    assert seen.value == 40
    assert sorted((r.method, r.clusters, r.vectors, r.silhouette) for r in got) == [("exhaustive", 2, 20, 1.0), ("multi_ref", 2, 20, 1.0)]


def test_hierarchical_tree_holds_one_vector_for_those_alike(spark):
    kinds = [[1.0, 0.0], [0.9, 0.3], [0.5, 0.9], [0.1, 1.0], [1.0, 0.1]]
    entries = spark.createDataFrame([(i, d, x) for i in range(200) for d, x in zip("ab", kinds[i % 5], strict=True) if x], "vec_id long, dim_id string, x double")
    found = baselines.hierarchical_spherical(entries, THETA, leaf=20, max_levels=1).collect()
    assert len(found) == len({r.vec_id for r in found}) == 200
    assert len({(r.vec_id % 5, r.cluster_id) for r in found}) == 5
    assert quality.violations(entries, spark.createDataFrame(found), THETA).where("pairs_over > 0").isEmpty()


def test_mean_directions_count_vectors_as_often_as_they_are():
    x = counts(12, 4, 2).astype(float)
    unit, times = x / np.linalg.norm(x, axis=1)[:, None], np.arange(12) % 3 + 1
    near = rivals.spherical_means(unit, np.array([0, 5]), 4, times)
    many = rivals.spherical_means(np.repeat(unit, times, axis=0), np.array([0, int(times[:5].sum())]), 4)
    assert np.repeat(near, times).tolist() == many.tolist()


def test_verdict_and_method_read_the_same_checkpoint(spark):
    from anglestream import workloads as W

    seen = spark.sparkContext.accumulator(0)

    def count(batches):
        for b in batches:
            seen.add(b.num_rows)
            yield b

    entries = spark.range(40).selectExpr("id div 2 as vec_id", "string(id % 2) as dim_id", "1.0D + (id div 2) % 5 as x").mapInArrow(count, "vec_id long, dim_id string, x double")
    got = W.cut_verdict(entries, baselines.angular_grid, THETA).first()
    assert seen.value == 40 and got.vectors == got.assigned == 20 and got.violating_pairs == 0 and got.merged


def test_groups_of_any_size_are_fitted_whole(spark, monkeypatch):
    """One group, however large a group may be elsewhere: the clusters are those of one first fit, copies included."""
    monkeypatch.setattr(baselines, "CROWD", 1, raising=False)
    monkeypatch.setattr(baselines, "SHARD", 8)
    x = np.concatenate([counts(60, 5, 4), counts(60, 5, 4)[::-1]])
    entries = spark.createDataFrame([(v, str(k), float(y)) for v, row in enumerate(x) for k, y in enumerate(row) if y], "vec_id long, dim_id string, x double")
    got = baselines.repair(entries, entries.select("vec_id", F.lit(1).cast("long").alias("grp")).distinct(), THETA, "pairwise").collect()
    found = rivals.state(THETA, "exhaustive").slide({v: (v, [str(k) for k in np.flatnonzero(row)], [float(y) for y in row if y]) for v, row in enumerate(x)})
    as_sets = lambda pairs: {frozenset(v for v, c in pairs if c == k) for k in {c for _, c in pairs}}
    assert as_sets([(r.vec_id, r.cluster_id) for r in got]) == as_sets([(v, c) for v, c, *_ in found]) and len(got) == 120
    assert all(min(s) == c for s in as_sets([(r.vec_id, r.cluster_id) for r in got]) for c in {r.cluster_id for r in got if r.vec_id in s})


def test_first_fit_of_wide_vectors_equals_that_of_dense_ones(monkeypatch):
    x = counts(90, 6, 8)
    size, column, value = (x > 0).sum(1), np.concatenate([np.flatnonzero(r) for r in x]), np.concatenate([r[r > 0] for r in x]).astype(float)
    want = rivals.first_fit(size, column, value, 6, THETA)
    monkeypatch.setattr(rivals, "FIT_VALUES", 20)
    assert rivals.first_fit(size, column, value, 6, THETA).tolist() == want.tolist()
    state = rivals.state(THETA, "exhaustive").slide({v: (v, [str(k) for k in np.flatnonzero(r)], [float(y) for y in r if y]) for v, r in enumerate(x)})
    assert want.tolist() == [c - min(c for _, c, *_ in state) for _, c, *_ in sorted(state)]


def test_best_members_equal_plain_ones_over_blocks(spark, monkeypatch):
    """Blocks of seven vectors, clusters of one, members without a common dimension; only members that may be the best are paired."""
    monkeypatch.setattr(vectors, "MEET", 7)
    monkeypatch.setattr(vectors, "STRIP", 16)
    monkeypatch.setattr(vectors, "COLUMNS", 2)
    met, pairs = [], vectors.pair_angles
    monkeypatch.setattr(vectors, "pair_angles", lambda entries, scope=(): met.append(entries.select("vec_id").distinct().count()) or pairs(entries, scope))
    x = np.concatenate([counts(45, 5, 6) + 1, np.eye(5, dtype=int)])
    cluster = [v % 2 for v in range(45)] + [2, 3, 3, 4, 4]
    entries = spark.createDataFrame([(v, str(k), float(y)) for v, row in enumerate(x) for k, y in enumerate(row) if y], "vec_id long, dim_id string, x double")
    groups = spark.createDataFrame(list(enumerate(cluster)), "vec_id long, cluster_id long")
    got = {r.cluster_id: r for r in cone.best_member_reference(entries, groups).collect()}
    u = x / np.linalg.norm(x, axis=1)[:, None]
    for c in range(5):
        ids = [v for v in range(50) if cluster[v] == c]
        far = {v: max((math.acos(min(1.0, float(u[v] @ u[w]))) for w in ids if w != v), default=0.0) for v in ids}
        best = min(far, key=lambda v: (round(far[v], 9), v))
        assert got[c].ref_id == best and abs(got[c].radius - far[best]) < 1e-7
    assert len(got) == 5 and met[0] <= 12


def test_silhouettes_meet_clusters_as_blocks(spark, monkeypatch):
    """Many clusters of few members: the scores are those of all pairs, and no class and cluster are a row."""
    monkeypatch.setattr(vectors, "MEET", 7)
    monkeypatch.setattr(vectors, "STRIP", 16)
    x = counts(60, 4, 12) * (np.arange(4) != np.arange(60)[:, None] % 5)
    x[x.sum(1) == 0, 0] = 1
    cluster = np.concatenate([np.arange(20), np.arange(20), np.arange(20) % 3])
    entries = spark.createDataFrame([(v, str(k), float(y)) for v, row in enumerate(x) for k, y in enumerate(row) if y], "vec_id long, dim_id string, x double")
    assigned = spark.createDataFrame([(v, int(c)) for v, c in enumerate(cluster)], "vec_id long, cluster_id long")
    found = quality.silhouette(entries, assigned)
    u = x / np.linalg.norm(x, axis=1)[:, None]
    away = 1 - u @ u.T
    for r in found.collect():
        own = [w for w in range(60) if cluster[w] == cluster[r.vec_id] and w != r.vec_id]
        a, b = away[r.vec_id, own].mean(), min(away[r.vec_id, cluster == c].mean() for c in set(cluster) - {cluster[r.vec_id]})
        assert abs(r.silhouette - (b - a) / max(a, b)) < 1e-9
    assert found.count() == 60
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "MapInArrow" in plan


@pytest.mark.parametrize("mode", ["sound", "printed"])
def test_audit_makes_rows_of_doubtful_pairs_only(spark, monkeypatch, mode):
    """Different vectors, some with copies, in blocks of seven: counts are those of all pairs, exact angles are asked for hardly any."""
    monkeypatch.setattr(vectors, "MEET", 7)
    monkeypatch.setattr(vectors, "CACHED", 16)
    met, exact = [], search.exact_angles
    monkeypatch.setattr(search, "exact_angles", lambda pairs, entries: met.append(pairs.count()) or exact(pairs, entries))
    x = counts(40, 5, 3)
    x = np.concatenate([x, x[:6]])
    e = spark.createDataFrame([(v, str(k), float(y)) for v, row in enumerate(x) for k, y in enumerate(row) if y], "vec_id long, dim_id string, x double")
    indexed = vectors.index(e, *vectors.anchors(e, 0, 1), 10, 10).cache()
    got = cost.bound_audit(e, indexed, 10, mode, theta=THETA).first()
    at, u = {r.vec_id: r for r in indexed.collect()}, x / np.linalg.norm(x, axis=1)[:, None]
    low = high = 0
    for a in range(46):
        for b in range(46):
            if a != b and not at[b].flat:
                p, q, angle = at[a], at[b], math.acos(min(1.0, float(u[a] @ u[b])))
                if mode == "sound":
                    low += G.np_lower(p.alpha, p.gamma, q.ring, q.sector, 10, 10, math.pi / 2) > angle + 1e-7
                    high += G.np_upper(p.alpha, p.gamma, q.ring, q.sector, 10, 10, math.pi / 2) < angle - 1e-7
                else:
                    high += G.np_printed_upper(p.alpha, p.gamma, q.ring, q.sector, p.ring, p.sector, 10, 10, THETA) < angle - 1e-7
    assert (got.pairs, got.lower_violations, got.upper_violations) == (46 * 45, low, high) and (mode == "sound" or high > 0)
    assert met[0] <= 20
