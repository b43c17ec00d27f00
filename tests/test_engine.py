"""The worked micro-network, invariants, and a dense reference of the whole loop."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from typedlinks import workloads
from typedlinks.operators import baselines, blocks, dense as small, geometry, loop, measures, mixture
from typedlinks.operators.loop import EmptyCluster, MutualRefiner
from typedlinks.operators.network import Network, choose_target
from typedlinks.operators.rank import AuthorityRanker, HubAuthorityRanker, SimpleRanker, WalkRanker, assert_ranking, global_shares, one_cluster, propagate
from typedlinks.sources import synth
from typedlinks.sources.store import load_parts, state_root  # noqa: F401
from typedlinks.streaming.links import run_to_end


@pytest.fixture(scope="module")
def micro(spark):
    links = spark.createDataFrame([("a", 1, 2), ("a", 2, 1), ("b", 2, 1), ("b", 3, 2)], "x string, y long, w long")
    return Network(links), spark.createDataFrame([("a", 0), ("b", 1)], "x string, k int")


def by(df, *keys):
    return {tuple(r[k] for k in keys) if len(keys) > 1 else r[keys[0]]: r for r in df.collect()}


def test_simple_ranking(micro):
    net, labels = micro
    assert {k: r["score"] for k, r in by(global_shares(net, "x"), "x").items()} == {"a": 0.5, "b": 0.5}
    ranks = SimpleRanker().rank(net, labels, 2)
    assert_ranking(ranks)
    pky = by(ranks.pky, "y")
    assert [round(pky[1].p0, 6), round(pky[2].p0, 6), pky[3].p0] == [0.666667, 0.333333, 0.0]
    pkx = by(propagate(net, ranks.pky, 2), "x")
    assert pkx["a"].p0 == pytest.approx(5 / 6) and pkx["a"].p1 == pytest.approx(1 / 6)


def test_mixture_and_distance(micro):
    net, labels = micro
    pky = SimpleRanker().rank(net, labels, 2).pky
    pkx = propagate(net, pky, 2)
    post = by(mixture.link_posterior(net, pkx, pky, [0.5, 0.5]), "x", "y")
    assert post["a", 2].p0 == pytest.approx(5 / 6) and post["a", 1].p0 == pytest.approx(1.0)
    prior, trace = mixture.fit_prior(net, pkx, pky, 2, 5)
    assert prior == pytest.approx([0.5, 0.5])
    assert all(b >= a - 1e-9 for a, b in zip(trace, trace[1:], strict=False))
    whole, _ = mixture.fit_prior(net, pkx, pky, 2, 5, shortcut=False)
    assert whole == pytest.approx(prior, abs=1e-12)
    coef = mixture.coefficients(pkx, prior)
    d = by(geometry.distances(coef, geometry.centres(coef, labels)), "x", "k")
    assert d["a", 1].distance == pytest.approx(8 / 13) and abs(d["a", 0].distance) < 1e-12


def test_one_cluster_is_the_global_ranking(micro):
    net, _ = micro
    fit = MutualRefiner(1).fit(net)
    assert fit.n_iter == 1
    assert {r.y: round(r.p0, 9) for r in fit.pky.collect()} == {r.y: round(r.score, 9) for r in global_shares(net, "y").collect()}


def test_fixed_point_of_separate_blocks(spark):
    rows = [(i, 100 + j, 1 + (i + j) % 3) for i in range(4) for j in range(6)] + [(10 + i, 200 + j, 1 + (i * j) % 2) for i in range(4) for j in range(6)]
    net = Network(spark.createDataFrame(rows, "x long, y long, w long"))
    truth = net.links.select("x").distinct().withColumn("k", (F.col("x") >= 10).cast("int"))
    fit = MutualRefiner(2, init=truth).fit(net)
    assert fit.n_iter == 1 and measures.nmi_of(fit.labels, truth.withColumnRenamed("k", "t")) == pytest.approx(1.0)
    assert all({round(r.c0, 9), round(r.c1, 9)} == {0.0, 1.0} for r in fit.coef.collect())
    again = fit.predict(Network(net.links.filter("x IN (0, 10)")))
    own = by(fit.coef, "x")
    assert all(r.c0 == pytest.approx(own[r.x].c0) for r in again.collect())
    for labels in (baselines.baseline_jaccard_ncut(net, 2), baselines.baseline_simrank_ncut(net, 2, rounds=2), baselines.ncut_subspace(baselines.jaccard(net), 2, rounds=15)):
        assert measures.nmi_of(labels, truth.withColumnRenamed("k", "t")) == pytest.approx(1.0)


def test_saved_fit(spark, micro, tmp_path):
    net, labels = micro
    fit = MutualRefiner(2, init=labels).fit(net)
    fit.save(f"file://{tmp_path}/fit")
    back = loop.Fit.load(spark, f"file://{tmp_path}/fit")
    assert back.prior == fit.prior and sorted(back.labels.collect()) == sorted(fit.labels.collect())


def test_empty_cluster_is_told(spark):
    net = Network(spark.createDataFrame([(1, 1, 1), (2, 1, 1)], "x long, y long, w long"))
    with pytest.raises(EmptyCluster):
        MutualRefiner(3, max_restarts=1).fit(net)


def test_checks_and_target_choice(spark):
    with pytest.raises(ValueError):
        Network(spark.createDataFrame([(1, 1, -1.0)], "x long, y long, w double")).check()
    df = spark.createDataFrame([(1, 1), (1, 2), (2, 3)], "a long, b long")
    assert choose_target(df, "a", "b").first()["target"] == "a"


def dense(w, label, k, rounds, em_rounds=5):
    """The loop in numpy."""
    label = label.copy()
    for _ in range(rounds):
        pky = np.array([w[label == i].sum(axis=0) / w[label == i].sum() for i in range(k)])
        g = w @ pky.T
        pkx = (g / g.sum(axis=0)).T
        u = np.full(k, 1 / k)
        for _ in range(em_rounds):
            v = u[:, None, None] * pkx[:, :, None] * pky[:, None, :]
            z = v.sum(axis=0)
            post = np.where(z > 0, v / np.where(z > 0, z, 1), 0)
            u = (post * w).sum(axis=(1, 2)) / w[z > 0].sum()
        c = (pkx * u[:, None]).T
        c = c / c.sum(axis=1, keepdims=True)
        m = np.array([c[label == i].mean(axis=0) for i in range(k)])
        d = 1 - (c @ m.T) / (np.linalg.norm(c, axis=1)[:, None] * np.linalg.norm(m, axis=1)[None])
        label = np.round(d, 9).argmin(axis=1)
    return label


def test_loop_against_numpy(spark):
    rng = np.random.default_rng(4)
    w = rng.integers(0, 4, (12, 40)) * (rng.random((12, 40)) < 0.5)
    rows = [(int(i), int(j), int(w[i, j])) for i, j in zip(*np.nonzero(w), strict=True)]
    net = Network(spark.createDataFrame(rows, "x long, y long, w long"))
    fit = MutualRefiner(2, init="modulo", max_iter=2, eps=-1.0, final_rank=False).fit(net)
    want = dense(w, np.arange(12) % 2, 2, 2)
    assert [r.k for r in fit.labels.orderBy("x").collect()] == want.tolist()


def test_authority_reductions(spark, micro):
    net, labels = micro
    one = one_cluster(net)
    ranks = AuthorityRanker(1.0, 1).rank(net, one, 1)
    assert {r.x: round(r.score, 9) for r in ranks.rin.collect()} == {"a": 0.5, "b": 0.5}
    assert_ranking(AuthorityRanker(1.0, 4).rank(net, labels, 2))
    flat = Network(spark.createDataFrame([(i, j, i * j) for i in (1, 2) for j in (1, 2, 3)], "x long, y long, w long"))
    auth = by(AuthorityRanker(1.0, 3).rank(flat, one_cluster(flat), 1).pky, "y")
    assert all(auth[r.y].p0 == pytest.approx(r.score) for r in global_shares(flat, "y").collect())
    hub = by(HubAuthorityRanker(6, 1).scores(net)[1], "y")
    ours = by(AuthorityRanker(1.0, 6).rank(net, one, 1).pky, "y")
    assert all(hub[y].score == pytest.approx(ours[y].p0) for y in hub)


def test_walk(spark):
    edges = spark.createDataFrame([(1, 2, 1.0), (2, 3, 1.0), (3, 1, 1.0), (1, 3, 1.0)], "src long, dst long, w double")
    score = {r.id: r.score for r in WalkRanker(0.85, 60).scores(edges).collect()}
    m = np.array([[0, 0, 1], [0.5, 0, 0], [0.5, 1, 0]])
    v = np.full(3, 1 / 3)
    for _ in range(60):
        v = 0.85 * m @ v + 0.15 / 3
    assert [score[i] for i in (1, 2, 3)] == pytest.approx(v.tolist())
    seeded = {r.id: r.score for r in WalkRanker(0.85, 30, spark.createDataFrame([(2,)], "id long")).scores(edges).collect()}
    assert seeded[2] > score[2]


def test_measures(spark):
    a = spark.createDataFrame([(1, 0), (2, 0), (3, 1), (4, 1)], "x long, k int")
    same = spark.createDataFrame([(1, "q"), (2, "q"), (3, "p"), (4, "p")], "x long, t string")
    apart = spark.createDataFrame([(1, "q"), (2, "p"), (3, "q"), (4, "p")], "x long, t string")
    assert measures.nmi_of(a, same) == pytest.approx(1.0) and measures.nmi_of(a, apart) == pytest.approx(0.0)
    assert measures.purity(measures.contingency(a, apart)).first()[0] == pytest.approx(0.5)


def test_adjacency_chunks_hold_all_links(spark):
    net = Network(spark.createDataFrame([(i, 1, 1) for i in range(50)] + [(1, 2, 3)], "x long, y long, w long"))
    adj = net.adjacency(chunk=8)
    assert adj.filter("y = 1").count() > 1
    assert adj.select(F.explode("adj").alias("e")).count() == 51


def test_planted_networks_are_recovered(spark):
    links = synth.sampled_links(spark, synth.SETTINGS[4], seed=3).cache()
    cells = {(r.i, r.j): r.w for r in links.groupBy(F.floor(F.col("x") / 1000000).alias("i"), F.floor(F.col("y") / 1000000).alias("j")).agg(F.sum("w").alias("w")).collect()}
    for i, row in enumerate(synth.SETTINGS[4].transition):
        whole = sum(cells[i, j] for j in range(3))
        assert [cells[i, j] / whole for j in range(3)] == pytest.approx(list(row), abs=0.03)
    truth = synth.truth_x(spark, synth.SETTINGS[4])
    assert measures.nmi_of(baselines.baseline_jaccard_ncut(Network(links), 3), truth) > 0.9
    fit = loop.best_of(Network(links), MutualRefiner(3, AuthorityRanker(1.0, 4), max_iter=6, final_rank=False), 2)
    assert measures.nmi_of(fit.labels, truth) > 0.8


def test_planted_source(spark):
    spark.dataSource.register(synth.planted_source())
    got = spark.read.format("planted").option("setting", 2).option("partitions", 3).load()
    assert got.count() == 3 * synth.SETTINGS[2].links


def test_restart_and_reseed(spark):
    """A given start that loses a cluster: another start, or the target farthest from its centre."""
    rows = [(i, j, 1) for i in range(6) for j in range(5)] + [(6, 10 + j, 2) for j in range(5)] + [(6, 0, 1)]
    net = Network(spark.createDataFrame(rows, "x long, y long, w long"))
    start = spark.createDataFrame([(i, i % 3) for i in range(6)] + [(6, 2)], "x long, k int")
    fit = MutualRefiner(3, init=start, max_iter=4, on_empty="reseed", final_rank=False).fit(net)
    assert {r.k for r in fit.labels.collect()} == {0, 1, 2}
    with pytest.raises(EmptyCluster, match="2 starts"):
        MutualRefiner(3, init=start, max_iter=2, max_restarts=1, final_rank=False).fit(Network(net.links.filter("x < 6")))
    labels = spark.createDataFrame([(1, 0), (2, 0), (3, 1)], "x long, k int")
    dist = spark.createDataFrame([(1, 0, 0.1), (2, 0, 0.3), (3, 1, 0.3), (1, 1, 9.0)], "x long, k int, distance double")
    assert {r.x: r.k for r in geometry.reseeded(labels, dist, 4).collect()} == {1: 0, 2: 2, 3: 3}


def test_ranks_go_on_from_the_last_round(spark):
    links = synth.sampled_links(spark, synth.Planted(nx=4, ny=30, density=30), seed=2).cache()
    rounds = {}
    for start in ("uniform", "previous"):
        fit = MutualRefiner(3, AuthorityRanker(1.0, 6, 1e-2, start), init="modulo", max_iter=2, eps=-1.0, on_empty="reseed", final_rank=False).fit(Network(links))
        rounds[start] = [h["rank_rounds"] for h in fit.history]
    assert rounds["previous"][0] == rounds["uniform"][0] and sum(rounds["previous"]) <= sum(rounds["uniform"])


def test_small_networks_in_tasks_follow_the_operators(spark):
    x, y, w, truth = synth.sampled_arrays(synth.Varied(density=30, targets=(4, 5, 3), attributes=(40, 50, 30)), 3)
    net, ids = small.Small.of(x, y, w)
    links = Network(spark.createDataFrame([tuple(map(int, r)) for r in zip(x, y, w, strict=True)], "x long, y long, w long"))
    start = np.arange(len(ids)) % 3
    label = net.step(net.step(start, 3), 3)
    given = spark.createDataFrame([(int(i), int(k)) for i, k in zip(ids, start, strict=True)], "x long, k int")
    fit = MutualRefiner(3, init=given, max_iter=2, eps=-1.0, final_rank=False).fit(links)
    assert [r.k for r in fit.labels.orderBy("x").collect()] == label.tolist()
    assert net.refine(3, 5)[0] is None or len(net.refine(3, 5)[0]) == len(ids)
    for r in (2, 3):
        mine = {(q.a, q.b): q.s for q in baselines.simrank_targets(links, rounds=r).collect()}
        theirs = {(q.a, q.b): q.s for q in baselines.simrank(links, rounds=r)[0].collect()}
        s = net.simrank(rounds=r)
        for i, a in enumerate(ids.tolist()):
            for j, b in enumerate(ids.tolist()):
                assert mine.get((a, b), 0.0) == pytest.approx(theirs.get((a, b), 0.0)) == pytest.approx(s[i, j])
    jac = {(q.a, q.b): q.s for q in baselines.jaccard(links).collect()}
    s = net.jaccard()
    assert all(jac.get((a, b), 0.0) == pytest.approx(s[i, j]) for i, a in enumerate(ids.tolist()) for j, b in enumerate(ids.tolist()))
    t = truth(ids)
    other = measures.nmi_of(spark.createDataFrame(list(zip(ids.tolist(), label.tolist(), strict=True)), "x long, k int"), spark.createDataFrame(list(zip(ids.tolist(), t.tolist(), strict=True)), "x long, t long"))
    assert small.nmi(label, t) == pytest.approx(other)


def test_reported_trends(spark):
    """Authority beats simple, separation and density help, Jaccard is the weakest where clusters are hard to tell."""
    nmi = {(r.setting, r.algorithm): r.nmi for r in workloads.accuracy(spark, runs=20).collect()}
    assert all(nmi[s, "authority"] > nmi[s, "simple"] - 0.01 for s in range(1, 6))
    for a in ("simple", "authority", "jaccard_ncut"):
        assert nmi[3, a] > nmi[1, a] > nmi[2, a] and nmi[4, a] > nmi[1, a] > nmi[5, a]
    assert all(nmi[s, a] > nmi[s, "jaccard_ncut"] for s in (2, 5) for a in ("simple", "authority"))
    poor = {r.algorithm: r.nmi for r in workloads.accuracy(spark, settings=(5,), runs=20, density=40).collect()}
    assert min(poor["simple"], poor["authority"]) > max(poor["simrank_ncut"], poor["jaccard_ncut"])


def test_simrank_grows_faster_than_refinement(spark):
    took = {(r.factor, r.algorithm): r.seconds for r in workloads.scaling(spark, factors=(2, 16)).collect()}
    growth = lambda a: took[16, a] / took[2, a]
    assert growth("simrank_ncut") > growth("authority")


def test_fixed_rounds_are_all_run(spark):
    """A negative ``eps``: no stop at labels that stay, and with "keep" none for a cluster without targets."""
    net = Network(spark.createDataFrame([(i, 10 * (i % 2) + j, 1) for i in range(6) for j in range(3)], "x long, y long, w long"))
    fit = MutualRefiner(2, init="modulo", max_iter=3, eps=-1.0, final_rank=False).fit(net)
    assert [h["changed"] for h in fit.history] == [0.0, 0.0, 0.0]
    start = spark.createDataFrame([(i, i % 2) for i in range(6)], "x long, k int")
    fit = MutualRefiner(3, init=start, max_iter=2, eps=-1.0, on_empty="keep", final_rank=False).fit(net)
    assert fit.n_iter == 2 and {r.x: r.k for r in fit.labels.collect()} == {i: i % 2 for i in range(6)} and fit.prior[0][2] == 0.0


def test_pairs_of_jaccard_are_not_shuffled(spark, monkeypatch):
    """Several ranges of ids; the plan has no exchange by pairs."""
    monkeypatch.setattr(baselines, "PART_PAIRS", 40)
    rng = np.random.default_rng(5)
    w = rng.integers(0, 4, (14, 25)) * (rng.random((14, 25)) < 0.3)
    net = Network(spark.createDataFrame([(i * 7, j, int(w[i, j])) for i, j in zip(*map(np.ndarray.tolist, np.nonzero(w)), strict=True)], "x long, y long, w long"))
    for weighted, v in ((False, (w > 0).astype(int)), (True, w)):
        out = baselines.jaccard(net, weighted)
        assert "hashpartitioning(a" not in out._jdf.queryExecution().executedPlan().toString()
        want = {(7 * i, 7 * j): least / np.maximum(v[i], v[j]).sum() for i in range(14) for j in range(14) if (least := np.minimum(v[i], v[j]).sum())}
        rows = out.collect()
        assert len(rows) == len(want) and {(r.a, r.b): r.s for r in rows} == pytest.approx(want)


def test_streams_end_in_files(spark, tmp_path):
    """Rows of a stream's result stay with the tasks that made them; a later complete result replaces the one before."""
    for i in range(3):
        spark.range(i * 10, i * 10 + 10).selectExpr("id", "id % 2 AS k").coalesce(1).write.mode("append").parquet(f"file://{tmp_path}/in")
    stream = spark.readStream.schema("id long, k long").option("maxFilesPerTrigger", 1).parquet(f"file://{tmp_path}/in")
    rows = run_to_end(stream)
    assert rows.inputFiles() and sorted(r.id for r in rows.collect()) == list(range(30))
    sums = run_to_end(stream.groupBy("k").count(), "complete")
    assert sums.inputFiles() and sorted(tuple(r) for r in sums.collect()) == [(0, 15), (1, 15)]


def test_one_walk_for_trusted_words(spark):
    """The walk that the query doesn't return isn't made."""
    from pathlib import Path

    import __spark_entry__ as entry

    tables = lambda: len(list(Path(state_root(spark).removeprefix("file://")).glob("walk-*")))
    before = tables()
    entry.queries()["trust_rank_words_r3"](spark, "/root/testdata/sf0.001")
    assert tables() - before == 3


def test_experiments_draw_from_the_documents(spark):
    sf = "/root/testdata/sf0.001"
    docs = workloads.table(spark, sf, "documents").toPandas()
    given = workloads.popularity(spark, sf, attributes=50)
    size = docs.assign(n=docs.text.str.len()).groupby("lang").n.sum().sort_values(ascending=False)
    import collections
    import re

    for lang, (lengths, counts) in zip(size.index[:3], given, strict=True):
        texts = docs[docs.lang == lang].text
        assert len(lengths) == 1000 and lengths[0] == texts.str.len().max() and lengths == sorted(lengths, reverse=True)
        seen = collections.Counter(w for t in texts for w in re.findall(workloads.WORD, t.lower()))
        assert counts == sorted(seen.values(), reverse=True)[:50]
    _, y, w, _ = synth.sampled_arrays(synth.GRID_SETTINGS[1], 1, given=given)
    assert w.sum() == 70 * 45 and len(np.unique(y)) <= 150
    rows = workloads.accuracy(spark, settings=(4,), datasets=1, runs=2, given=given).collect()
    assert {r.algorithm: r.runs for r in rows} == {"simple": 2, "authority": 2, "jaccard_ncut": 1, "simrank_ncut": 1}


def test_nearest_neighbours(spark, monkeypatch):
    """Tiles in several groups and chunks against all pairs at once; copies tie by id."""
    rng = np.random.default_rng(2)
    v = rng.integers(-3, 4, (60, 4)).astype(float)
    v[v.any(axis=1) == 0] = 1.0
    df = spark.createDataFrame([(i * 3, r.tolist()) for i, r in enumerate(v)], "vec_id long, embedding array<double>")
    monkeypatch.setattr(workloads, "table", lambda *_: df)
    got = {}
    for r in workloads.nearest_neighbours(spark, "", n=4, tile=7, wide=2, chunk=3).collect():
        got.setdefault(r.y1 // 3, set()).add(r.y2 // 3)
    u = v / np.linalg.norm(v, axis=1, keepdims=True)
    c = u @ u.T
    np.fill_diagonal(c, -2)
    for i in range(60):
        assert len(got[i]) == 4
        assert sorted(c[i, list(got[i])]) == pytest.approx(sorted(c[i])[-4:])


def test_simrank_of_many_targets(spark, monkeypatch):
    """Above the bound of one matrix: small components in tasks, a large one by joins, as the plain rounds give them."""
    rows = [(i, 100 + j, 1) for i in range(5) for j in range(6) if (i + j) % 3] + [(i, 200 + j, 2) for i in range(10, 13) for j in range(4) if (i * j) % 3 != 1]
    net = Network(spark.createDataFrame(rows, "x long, y long, w long"))
    monkeypatch.setattr(baselines, "MOST_TARGETS", 4)
    monkeypatch.setattr(baselines, "TASK_TARGETS", 3)
    assert {r.x: r.g for r in baselines.components(net).collect()} == {**dict.fromkeys(range(5), 0), **dict.fromkeys(range(10, 13), 10)}
    for rounds in (2, 3):
        want = {(r.a, r.b): r.s for r in baselines.simrank(net, rounds=rounds)[0].collect()}
        assert {(r.a, r.b): r.s for r in baselines.simrank_targets(net, rounds=rounds).collect()} == pytest.approx(want)


def test_two_rounds_of_simrank_by_ranges_of_rows(monkeypatch):
    """As by matrices, in whatever blocks and cut lists: attributes that all targets have, a target that all have, lone links."""
    rng = np.random.default_rng(6)
    on = rng.random((300, 90)) < 0.03
    on[:4] = on[:, 7] = True
    y, x = np.nonzero(on)
    want = small.Small.of(x, y, np.ones(len(x)))[0].simrank(rounds=2)
    for block, longest in ((1, 2), (100, 3), (1 << 15, 64)):
        monkeypatch.setattr(small, "BLOCK", block)
        monkeypatch.setattr(small, "LONGEST", longest)
        net = small.Wide(90, on.sum(axis=1), x.astype(np.uint8))
        assert np.hstack([net.two_rounds(lo, min(lo + 40, 90)) for lo in range(0, 90, 40)]) == pytest.approx(want, abs=1e-12)
    net, ids = small.Wide.of(np.char.add("t", np.tile(x + 10, 2).astype(str)), np.tile(y * 5, 2))
    assert ids.tolist() == [f"t{i + 10}" for i in range(90)] and net.all_rows(wide=7) == pytest.approx(want, abs=1e-12)


def test_simrank_of_a_large_component_shuffles_no_pairs(spark, monkeypatch):
    """Two rounds of few targets, and of components above a task's bound: equal to the plain rounds, joins of pairs aren't called."""

    def joined(*_):
        raise AssertionError("pairs of targets would be shuffled")

    rng = np.random.default_rng(4)
    rows = [(f"t{i}", f"a{j}", 1) for i in range(40) for j in range(70) if rng.random() < 0.1 or j == 69]
    rows += [(f"t{i}", f"b{j}", 2) for i in range(50, 62) for j in range(20) if rng.random() < 0.4] + [("z1", "c1", 1), ("z2", "c1", 1)]
    net = Network(spark.createDataFrame(rows, "x string, y string, w long"))
    want = {(r.a, r.b): r.s for r in baselines.simrank(net, rounds=2)[0].collect()}
    for name, value in (("TASK_TARGETS", 3), ("PACKED_LINKS", 30), ("WIDE_BYTES", 8 * 40 * 5), ("simrank_joined", joined), ("simrank_matrix", joined)):
        monkeypatch.setattr(baselines, name, value)
    for most in (4000, 4):
        monkeypatch.setattr(baselines, "MOST_TARGETS", most)
        got = baselines.simrank_targets(net, rounds=2).collect()
        assert len(got) == len(want) and {(r.a, r.b): r.s for r in got} == pytest.approx(want)


def by_chance(spark, m=12, n=40, ids=str):
    rng = np.random.default_rng(8)
    w = rng.integers(1, 5, (m, n)) * (rng.random((m, n)) < 0.25)
    w[: m // 2, : n // 2] *= 4
    rows = [(ids(i), f"w{j}", int(w[i, j])) for i, j in zip(*map(np.ndarray.tolist, np.nonzero(w)), strict=True)]
    return Network(spark.createDataFrame(rows, f"x {'string' if ids is str else 'long'}, y string, w long"))


@pytest.mark.parametrize("start", [None, "simple", "previous"])
def test_scans_of_blocks_do_as_joins(spark, monkeypatch, start):
    """Several blocks, sums by pieces in tasks; ranks, priors, likelihoods, rounds and labels of a fit are those of the joins."""
    monkeypatch.setattr(blocks, "BLOCK", 5)
    monkeypatch.setattr(blocks, "PIECE", 5)
    monkeypatch.setattr(blocks, "DIRECT_BYTES", 0)
    net = by_chance(spark)
    ranker = AuthorityRanker(1.0, 3, 0.2, start) if start else SimpleRanker()
    refiner = MutualRefiner(3, ranker, em_rounds=2, seed=2, max_iter=2, final_rank=False, on_empty="reseed")
    laid = blocks.by_attribute(net, 3)
    assert laid.blocks.files > 3 and laid.blocks.links == net.links.count()
    assert blocks.by_attribute(net, 1 << 20).blocks is None and laid.reweight(F.lit(2)).blocks is None
    one, two = refiner.fit(net), refiner.fit(laid)
    assert [h["rank_rounds"] for h in one.history] == [h["rank_rounds"] for h in two.history]
    for a, b in zip(one.history, two.history, strict=True):
        assert a["changed"] == pytest.approx(b["changed"]) and a["prior"] == pytest.approx(b["prior"]) and a["loglik_by_round"] == pytest.approx(b["loglik_by_round"])
    assert {r.x: r.k for r in one.labels.collect()} == {r.x: r.k for r in two.labels.collect()}
    for a, b, key in ((one.pky, two.pky, "y"), (one.pkx[0], two.pkx[0], "x"), (one.coef, two.coef, "x"), (one.rin, two.rin, "x"), (one.centre, two.centre, "k")):
        left, right = by(a, key), by(b, key)
        assert left.keys() == right.keys()
        assert all(tuple(left[i][c] for c in a.columns if c != key) == pytest.approx(tuple(right[i][c] for c in a.columns if c != key)) for i in left)
    assert one.sizes["propagated"] == pytest.approx(two.sizes["propagated"])


def test_rank_starts_scans_blocks(spark, monkeypatch):
    """No state of attributes is written in a ranking's rounds."""
    from pathlib import Path

    root, net = Path(state_root(spark).removeprefix("file://")), by_chance(spark)
    monkeypatch.setattr(workloads, "group_word", lambda *_: net)
    tables = {p.name for p in root.rglob("authority-*")}
    rows = workloads.rank_starts(spark, "", most=2, max_iter=1).collect()
    assert [(r.start, r.n_iter) for r in rows] == [("uniform", 1), ("simple", 1), ("previous", 1)] and all(1 <= r.rank_rounds <= 2 for r in rows)
    assert {p.name for p in root.rglob("authority-*")} == tables


def test_documents_are_fitted_by_scans(spark):
    """No link with its products is written in a round of the mixture."""
    from pathlib import Path

    root = Path(state_root(spark).removeprefix("file://"))
    tables = {p.name for p in root.rglob("joint-*")}
    assert 0.0 <= workloads.documents_by_language(spark, "/root/testdata/sf0.001", max_iter=1) <= 1.0
    assert {p.name for p in root.rglob("joint-*")} == tables
