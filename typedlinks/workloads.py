"""Networks carried by the given tables, and the experiments on them."""

from __future__ import annotations

import time
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .operators import baselines, loop, measures
from .operators.blocks import by_attribute
from .operators.loop import Fit, MutualRefiner
from .operators.network import Network, between
from .operators.rank import AuthorityRanker, SimpleRanker, TypedPopularityRanker, WalkRanker
from .sources import synth
from .sources.store import cut

WORD = "[a-zà-öø-ÿ]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


# networks


def supplier_part(spark: SparkSession, sf_dir: str) -> Network:
    return Network.from_observations(table(spark, sf_dir, "lineitem"), "l_suppkey", "l_partkey")


def part_peers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Network.co_occurrence(table(spark, sf_dir, "lineitem"), "l_orderkey", "l_partkey")


def supplier_peers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Network.co_occurrence(table(spark, sf_dir, "lineitem"), "l_orderkey", "l_suppkey")


def words(docs: DataFrame, *keys) -> DataFrame:
    return docs.select(*keys, F.explode(F.regexp_extract_all(F.lower("text"), F.lit(WORD), F.lit(0))).alias("word"))


def group_key():
    return F.concat_ws("|", "source", "lang").alias("grp")


def group_word(spark: SparkSession, sf_dir: str) -> Network:
    return Network.from_observations(words(table(spark, sf_dir, "documents"), group_key()), "grp", "word")


def document_word(spark: SparkSession, sf_dir: str) -> Network:
    return Network.from_observations(words(table(spark, sf_dir, "documents"), "doc_id"), "doc_id", "word")


def word_peers(spark: SparkSession, sf_dir: str, top: int = 500) -> DataFrame:
    """Words that meet in a document, among the ``top`` most frequent ones: at most top squared pairs."""
    seen = words(table(spark, sf_dir, "documents"), "doc_id")
    best = seen.groupBy("word").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "word").limit(top).select("word")
    return Network.co_occurrence(seen.join(F.broadcast(best), "word", "left_semi"), "doc_id", "word")


def group_truth(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents").select(group_key(), "lang").distinct().select(F.col("grp").alias("x"), F.col("lang").alias("t"))


def hrefs(pages: DataFrame, *keys) -> DataFrame:
    return pages.select(*keys, F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href"))


def page_href(spark: SparkSession, sf_dir: str) -> Network:
    return Network.from_observations(hrefs(table(spark, sf_dir, "pages"), "page_id"), "page_id", "href")


def event_user(spark: SparkSession, sf_dir: str) -> Network:
    return Network.from_observations(table(spark, sf_dir, "events"), "event_type", "user_id")


def star(spark: SparkSession, sf_dir: str) -> list[Network]:
    """Supplier to part, to customer and to brand."""
    items = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey")
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    parts = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), "p_brand")
    return [
        Network.from_observations(items, "l_suppkey", "l_partkey"),
        Network.from_observations(items.join(orders, "l_orderkey"), "l_suppkey", "o_custkey"),
        Network.from_observations(items.join(parts, "l_partkey"), "l_suppkey", "p_brand"),
    ]


def toy(spark: SparkSession, sf_dir: str) -> Network:
    """Two languages, 10 groups each by words, 100 most frequent words each."""
    seen = words(table(spark, sf_dir, "documents").filter(F.col("lang").isin("en", "de")), group_key(), "lang", "source")
    groups = seen.groupBy("lang", "grp", "source").agg(F.count(F.lit(1)).alias("n"))
    best = groups.withColumn("r", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "grp"))).filter("r <= 10").select("grp")
    counts = seen.groupBy("lang", "word").agg(F.count(F.lit(1)).alias("n"))
    common = counts.withColumn("r", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "word"))).filter("r <= 100").select("word").distinct()
    kept = seen.join(F.broadcast(best), "grp", "left_semi").join(F.broadcast(common), "word", "left_semi")
    return Network(cut(Network.from_observations(kept, "grp", "word").links, "toy"))


def toy_truth(net: Network) -> DataFrame:
    return net.links.select("x").distinct().select("x", F.substring_index("x", "|", -1).alias("t"))


def bad_start(net: Network) -> DataFrame:
    """Of each language's ten groups the first seven in cluster 0, the last three in cluster 1."""
    own = toy_truth(net)
    place = F.row_number().over(Window.partitionBy("t").orderBy("x"))
    return own.select("x", F.when(place <= 7, 0).otherwise(1).alias("k"))


def language_number(lang):
    return F.when(lang == "de", 0).when(lang == "en", 1).when(lang == "es", 2).otherwise(3)


def language_start(net: Network, k: int) -> DataFrame:
    """Start labels that SQL can say as well: number of the language, one more for every tenth source, modulo K."""
    source = F.substring_index(F.substring_index("x", "|", 1), "src", -1).cast("int")
    code = language_number(F.substring_index("x", "|", -1)) + F.when(source % 10 == 0, 1).otherwise(0)
    return net.links.select("x").distinct().select("x", F.pmod(code, F.lit(k)).cast("int").alias("k"))


# experiments; each returns a small table of figures


def rows_of(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Top ten parts of each of three supplier clusters, after three rounds from a start by id."""
    net = supplier_part(spark, sf_dir)
    fit = MutualRefiner(3, init="modulo", max_iter=3).fit(replace(net, links=cut(net.links, "links")))
    return fit.top(10, "attribute").select("k", "place", F.col("id").alias("part"), F.round("score", 6).alias("score"))


def planted_network(spark: SparkSession, setting: int, seed: int | None = None, density: int | None = None, factor: int = 1) -> tuple[Network, DataFrame]:
    p = synth.SETTINGS[setting]
    p = replace(p, density=density) if density else p
    p = p.grown(factor)
    links = synth.expected_links(spark, p) if seed is None else synth.sampled_links(spark, p, seed)
    return Network(cut(links, "planted")), cut(synth.truth_x(spark, p), "truth")


def popularity(spark: SparkSession, sf_dir: str, attributes: int = 6400, steps: int = 1000) -> list[tuple]:
    """For each of the three languages with most text: lengths of its documents, at ``steps`` steps, and counts of its
    ``attributes`` most frequent words, both falling. All documents are read; small arrays come to the driver."""
    docs = table(spark, sf_dir, "documents").filter("lang IS NOT NULL")
    sizes = docs.select("lang", F.length("text").cast("long").alias("n")).filter("n > 0").groupBy("lang")
    at = [1 - (i + 0.5) / steps for i in range(steps)]
    lengths = sizes.agg(F.sum("n").alias("n"), F.percentile_approx("n", at, 100 * steps).alias("lengths")).orderBy(F.desc("n"), "lang").limit(3).collect()
    if len(lengths) < 3:
        raise ValueError("three languages are needed")
    seen = words(docs.filter(F.col("lang").isin([r["lang"] for r in lengths])), "lang").groupBy("lang", "word").agg(F.count(F.lit(1)).alias("n"))
    best = seen.withColumn("r", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "word"))).filter(F.col("r") <= attributes)
    counts = {r["lang"]: sorted(r["n"], reverse=True) for r in best.groupBy("lang").agg(F.collect_list("n").alias("n")).collect()}
    return [(r["lengths"], counts[r["lang"]]) for r in lengths]


GRID = "setting int, algorithm string, em_rounds int, density int, dataset int, run int, nmi double, iterations int"


def grid(spark: SparkSession, settings: tuple[int, ...] = (1, 2, 3, 4, 5), datasets: int = 10, runs: int = 100, em_rounds: tuple[int, ...] = (5,), density: int | None = None, rank_rounds: int = 5, simrank_rounds: int = 5, block: int = 10, baseline: bool = True, given: list[tuple] | None = None) -> DataFrame:
    """One row for each fit of each sampled network: both refinements ``runs`` times, both spectral baselines once.

    Each task makes a few networks of some thousand links by itself and fits them there, so that thousands of small
    fits need neither shuffles nor a job each; ``density`` sets the links of a target for all settings, ``given`` (see
    ``popularity``) how popular a table's objects are. A run that
    loses a cluster in all its starts counts as accuracy 0.
    """
    from .operators import dense

    def run(batches):
        import pandas as pd

        for batch in batches:
            for s, d, lot in zip(batch["setting"].tolist(), batch["dataset"].tolist(), batch["lot"].tolist(), strict=True):
                x, y, w, truth_of = synth.sampled_arrays(synth.GRID_SETTINGS[s], d + 1, density, given)
                net, ids = dense.Small.of(x, y, w)
                truth, out = truth_of(ids), []
                for r in range(lot * block, min(runs, (lot + 1) * block)):
                    for name, rounds in (("simple", 0), ("authority", rank_rounds)):
                        for t2 in em_rounds:
                            label, n = net.refine(3, 1000 * d + r, t2, rounds)
                            out.append((s, name, t2, density, d, r, 0.0 if label is None else dense.nmi(label, truth), n))
                if lot == 0 and baseline:
                    for name, sim in (("jaccard_ncut", net.jaccard()), ("simrank_ncut", net.simrank(rounds=simrank_rounds))):
                        out.append((s, name, None, density, d, None, dense.nmi(dense.ncut_labels(sim, 3), truth), None))
                frame = pd.DataFrame(out, columns=["setting", "algorithm", "em_rounds", "density", "dataset", "run", "nmi", "iterations"])
                yield frame.astype({c: "Int32" for c in ("setting", "em_rounds", "density", "dataset", "run", "iterations")})

    lots = -(-runs // block)
    cells = [(s, d, lot) for s in settings for d in range(datasets) for lot in range(lots)]
    tasks = spark.createDataFrame(cells, "setting int, dataset int, lot int").repartition(min(len(cells), 200), "setting", "dataset", "lot")
    return tasks.mapInPandas(run, GRID)


def accuracy(spark: SparkSession, **more) -> DataFrame:
    """(setting, algorithm, density, nmi, spread, runs): mean accuracy of both refinements and both spectral baselines."""
    return grid(spark, **more).groupBy("setting", "algorithm", "density").agg(F.avg("nmi").alias("nmi"), F.stddev_pop("nmi").alias("spread"), F.count(F.lit(1)).alias("runs"))


def em_rounds(spark: SparkSession, rounds: tuple[int, ...] = (0, 1, 2, 3, 5, 10, 20), **more) -> DataFrame:
    """(setting, algorithm, em_rounds, nmi): accuracy by rounds of the mixture."""
    return grid(spark, em_rounds=rounds, baseline=False, **more).groupBy("setting", "algorithm", "em_rounds").agg(F.avg("nmi").alias("nmi"))


def scaling(spark: SparkSession, factors: tuple[int, ...] = (1, 2, 4, 8), setting: int = 1, given: list[tuple] | None = None) -> DataFrame:
    """(factor, algorithm, links, seconds): time of one fit by network size, objects and links doubled each time, in a task each."""
    from .operators import dense

    def run(batches):
        import pandas as pd

        for batch in batches:
            for f, name in zip(batch["factor"].tolist(), batch["algorithm"].tolist(), strict=True):
                x, y, w, _ = synth.sampled_arrays(synth.GRID_SETTINGS[setting].grown(f), 1, given=given)
                net, _ = dense.Small.of(x, y, w)
                began = time.time()
                if name in ("simple", "authority"):
                    net.refine(3, 1, rank_rounds=0 if name == "simple" else 5)
                else:
                    dense.ncut_labels(net.jaccard() if name == "jaccard_ncut" else net.simrank(), 3)
                yield pd.DataFrame([(f, name, len(x), time.time() - began)], columns=["factor", "algorithm", "links", "seconds"])

    cells = [(f, a) for f in factors for a in ("simple", "authority", "jaccard_ncut", "simrank_ncut")]
    return spark.createDataFrame(cells, "factor int, algorithm string").repartition(len(cells), "factor", "algorithm").mapInPandas(run, "factor int, algorithm string, links long, seconds double")


def bad_start_trace(spark: SparkSession, sf_dir: str, assign_by: str = "centre") -> DataFrame:
    """(iter, changed, nmi): recovery of the toy network from the bad start, round by round."""
    net = toy(spark, sf_dir)
    truth, labels, out = cut(toy_truth(net), "truth"), bad_start(net), []
    for i in range(1, 7):
        try:
            fit = MutualRefiner(2, init=labels, max_iter=1, assign_by=assign_by, final_rank=False).fit(net)
        except loop.EmptyCluster:
            out.append((i, 1.0, 0.0))
            break
        labels = fit.labels
        out.append((i, fit.history[0]["changed"], measures.nmi_of(labels, truth)))
        if fit.history[0]["changed"] == 0:
            break
    return rows_of(spark, out, "iter int, changed double, nmi double")


def bibliography(spark: SparkSession, sf_dir: str, k: int = 15, top: int = 20000, lo: str = "1992-01-01", hi: str = "1999-01-01", rounds: int = 3, max_iter: int = 20) -> Fit:
    """The large run: suppliers by parts in a range of dates, authority with peers, alpha 0.95, to the stop rule."""
    orders = between(table(spark, sf_dir, "orders"), "o_orderdate", lo, hi).select(F.col("o_orderkey").alias("l_orderkey"))
    items = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_partkey").join(orders, "l_orderkey", "left_semi")
    net = Network.from_observations(items, "l_suppkey", "l_partkey").with_peers(Network.co_occurrence(items, "l_orderkey", "l_partkey")).top_attributes(top)
    net = Network(cut(net.links, "links"), cut(net.peers, "peers"))
    return MutualRefiner(k, AuthorityRanker(0.95, rounds), max_iter=max_iter, on_empty="reseed", max_restarts=20).fit(net)


def language_fit(spark: SparkSession, sf_dir: str, ranker: str = "simple", k: int = 4, seed: int = 1, max_iter: int = 10) -> tuple[Fit, float]:
    """Groups by words, with the accuracy against language."""
    net = group_word(spark, sf_dir)
    net = Network(cut(net.links, "links"), cut(word_peers(spark, sf_dir), "peers") if ranker == "authority" else None)
    fit = MutualRefiner(k, AuthorityRanker(0.95, 5) if ranker == "authority" else SimpleRanker(), seed=seed, max_iter=max_iter, on_empty="reseed").fit(net)
    return fit, measures.nmi_of(fit.labels, group_truth(spark, sf_dir))


def documents_by_language(spark: SparkSession, sf_dir: str, max_iter: int = 8) -> float:
    """The finer target: single documents."""
    net = by_attribute(Network(cut(document_word(spark, sf_dir).links, "links")), 4)
    fit = MutualRefiner(4, seed=1, max_iter=max_iter, final_rank=False, on_empty="reseed").fit(net)
    return measures.nmi_of(fit.labels, table(spark, sf_dir, "documents").select(F.col("doc_id").alias("x"), F.col("lang").alias("t")))


def web(spark: SparkSession, sf_dir: str, k: int = 4) -> Fit:
    return MutualRefiner(k, seed=1, max_iter=5, on_empty="reseed").fit(Network(cut(page_href(spark, sf_dir).links, "links")))


def host_href(spark: SparkSession, sf_dir: str) -> Network:
    return Network.from_observations(hrefs(table(spark, sf_dir, "pages"), F.parse_url("url", F.lit("HOST")).alias("host")), "host", "href")


def document_walk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(src, dst, w) between documents and their words, both ways."""
    net = document_word(spark, sf_dir)
    edges = cut(net.links.select(F.concat(F.lit("d"), F.col("x")).alias("src"), F.concat(F.lit("w"), F.col("y")).alias("dst"), "w"), "edges")
    return edges.unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))


def trusted_walk(spark: SparkSession, sf_dir: str, edges: DataFrame, rounds: int = 10) -> DataFrame:
    """Scores by a walk that restarts at words of trusted documents."""
    good = table(spark, sf_dir, "labels").filter("quality = 1 AND toxic = 0").select(F.concat(F.lit("d"), F.col("doc_id")).alias("id"))
    return WalkRanker(0.85, rounds, good).scores(edges)


def junk_resistant(spark: SparkSession, sf_dir: str, rounds: int = 10) -> tuple[DataFrame, DataFrame]:
    """Word scores by a walk that restarts anywhere, and by one that restarts at words of trusted documents."""
    both = document_walk(spark, sf_dir)
    return WalkRanker(0.85, rounds).scores(both), trusted_walk(spark, sf_dir, both, rounds)


def nearest_neighbours(spark: SparkSession, sf_dir: str, n: int = 10, tile: int = 512, wide: int = 8, chunk: int = 64) -> DataFrame:
    """(y1, y2, w) of each vector's ``n`` nearest by cosine, ties by id, over all pairs.

    Tiles of ``tile`` vectors are packed to a row each. A task holds ``wide`` tiles' worth of vectors and their best so
    far while ``chunk`` tiles pass; only products that reach a vector's n-th best are looked at.
    """
    import numpy as np
    import pandas as pd

    rows = table(spark, sf_dir, "embeddings").select("vec_id", "embedding").filter("embedding IS NOT NULL")
    tiles = max(1, -(-rows.count() // tile))
    groups, chunks = -(-tiles // wide), -(-tiles // chunk)

    def packed(parts: int, name: str) -> DataFrame:
        side = rows.groupBy(F.pmod(F.xxhash64("vec_id"), F.lit(parts)).alias("part")).agg(F.collect_list(F.struct("vec_id", "embedding")).alias("rows"))
        return cut(side.select("part", F.col("rows.vec_id").alias("ids"), F.flatten(F.col("rows.embedding")).alias("flat")), name)

    left = packed(groups, "groups").select(F.col("part").alias("g"), F.explode(F.sequence(F.lit(0), F.lit(chunks - 1))).alias("h"), F.lit(0).alias("side"), "ids", "flat")
    right = packed(tiles, "tiles").select(F.explode(F.sequence(F.lit(0), F.lit(groups - 1))).alias("g"), F.floor(F.col("part") / chunk).cast("int").alias("h"), F.lit(1).alias("side"), "ids", "flat")
    both = left.select(F.col("g").cast("int").alias("g"), "h", "side", "ids", "flat").unionByName(right).repartition(min(groups * chunks, 2000), "g", "h").sortWithinPartitions("g", "h", "side")

    def unit(ids, flat):
        v = np.asarray(flat, float).reshape(len(ids), -1)
        with np.errstate(invalid="ignore", divide="ignore"):
            return np.asarray(ids), v / np.linalg.norm(v, axis=1, keepdims=True)

    def best(batches):
        own = x = top = least = None

        def told():
            return pd.DataFrame({"y1": own[top[0]], "y2": top[1], "s": top[2]})

        for batch in batches:
            for side, ids, flat in zip(batch["side"], batch["ids"], batch["flat"], strict=True):
                if side == 0:
                    if own is not None:
                        yield told()
                    own, x = unit(ids, flat)
                    top, least = (np.empty(0, int), np.empty(0, own.dtype), np.empty(0)), np.full(len(own), -1.5)
                    continue
                other, y = unit(ids, flat)
                c = x @ y.T
                c[own[:, None] == other[None, :]] = -2
                bound = least
                if c.shape[1] > n:
                    bound = np.maximum(bound, np.partition(np.where(np.isnan(c), -2, c), -n, axis=1)[:, -n])
                i, j = np.nonzero(c >= bound[:, None])
                at, to, s = np.concatenate((top[0], i)), np.concatenate((top[1], other[j])), np.concatenate((top[2], c[i, j]))
                order = np.lexsort((to, -s, at))
                at, to, s = at[order], to[order], s[order]
                place = np.arange(len(at)) - np.searchsorted(at, at)
                kept = (place < n) & (s > -1.5)
                last = kept & (place == n - 1)
                top, least[at[last]] = (at[kept], to[kept], s[kept]), s[last]
        if own is not None:
            yield told()

    near = both.select("side", "ids", "flat").mapInPandas(best, "y1 long, y2 long, s double")
    rank = F.row_number().over(Window.partitionBy("y1").orderBy(F.desc("s"), "y2"))
    return near.withColumn("r", rank).filter(F.col("r") <= n).select("y1", "y2", F.lit(1).cast("long").alias("w"))


def negative_control(spark: SparkSession, sf_dir: str) -> float:
    """Labels that carry no signal: accuracy near what chance gives."""
    net = Network(cut(Network.one_type(nearest_neighbours(spark, sf_dir)).links, "links"))
    fit = MutualRefiner(10, seed=1, max_iter=4, final_rank=False, on_empty="reseed").fit(net)
    return measures.nmi_of(fit.labels, table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("x"), F.col("label").alias("t")))


def pruning(spark: SparkSession, sf_dir: str, cuts: tuple[float, ...] = (0.0, 0.5, 0.8, 0.9)) -> DataFrame:
    """(quantile, links, nmi, seconds) without the attributes below each quantile."""
    net, truth, out = Network(cut(group_word(spark, sf_dir).links, "links")), group_truth(spark, sf_dir), []
    for q in cuts:
        small = Network(cut((net.prune_attributes(q) if q else net).links, "links"))
        began = time.time()
        fit = MutualRefiner(4, seed=1, max_iter=5, final_rank=False, on_empty="reseed").fit(small)
        out.append((q, small.links.count(), measures.nmi_of(fit.labels, truth), time.time() - began))
    return rows_of(spark, out, "quantile double, links long, nmi double, seconds double")


def warm_starts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(start, n_iter, nmi): a random start against two seed targets for each cluster."""
    net, truth = Network(cut(group_word(spark, sf_dir).links, "links")), cut(group_truth(spark, sf_dir), "truth")
    seeds = truth.withColumn("r", F.row_number().over(Window.partitionBy("t").orderBy("x"))).filter("r <= 2").select("x", language_number(F.col("t")).alias("k"))
    out = []
    for name, init in (("random", "random"), ("seeds", loop.seeded_labels(net, cut(seeds, "seeds"), 4))):
        fit = MutualRefiner(4, init=init, seed=1, final_rank=False, on_empty="reseed").fit(net)
        out.append((name, fit.n_iter, measures.nmi_of(fit.labels, truth)))
    return rows_of(spark, out, "start string, n_iter int, nmi double")


def rank_starts(spark: SparkSession, sf_dir: str, tol: float = 1e-3, most: int = 10, max_iter: int = 4) -> DataFrame:
    """(start, rank_rounds, n_iter): rounds of the authority ranking to ``tol`` over a fit, by what each ranking starts from."""
    net, out = by_attribute(Network(cut(group_word(spark, sf_dir).links, "links")), 4), []
    for start in ("uniform", "simple", "previous"):
        fit = MutualRefiner(4, AuthorityRanker(1.0, most, tol, start), seed=1, max_iter=max_iter, final_rank=False, on_empty="reseed").fit(net)
        out.append((start, sum(h["rank_rounds"] for h in fit.history), fit.n_iter))
    return rows_of(spark, out, "start string, rank_rounds int, n_iter int")


def target_choice_ablation(spark: SparkSession) -> DataFrame:
    """(target, n_iter, nmi): clustering the smaller and the larger type of a planted network."""
    net, truth = planted_network(spark, 1, seed=1)
    out = []
    for name, n, t in (("smaller", net, truth), ("larger", net.transpose(), net.links.select(F.col("y").alias("x")).distinct().withColumn("t", F.floor(F.col("x") / 1000000)))):
        fit = MutualRefiner(3, seed=1, final_rank=False, allow_large_target=True, on_empty="reseed").fit(n)
        out.append((name, fit.n_iter, measures.nmi_of(fit.labels, t)))
    return rows_of(spark, out, "target string, n_iter int, nmi double")


def typed_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    nets = star(spark, sf_dir)
    parts = [n.links.select(F.lit("supplier").alias("src_type"), F.col("x").cast("string").alias("src"), F.lit(t).alias("dst_type"), F.col("y").cast("string").alias("dst"), "w") for n, t in zip(nets[:2], ("part", "customer"), strict=True)]
    one = parts[0].unionByName(parts[1])
    return one.unionByName(one.select(F.col("dst_type").alias("src_type"), F.col("dst").alias("src"), F.col("src_type").alias("dst_type"), F.col("src").alias("dst"), "w"))


def typed_popularity(spark: SparkSession, sf_dir: str, rounds: int = 3) -> DataFrame:
    factors = {("supplier", "part"): 1.0, ("supplier", "customer"): 1.0, ("part", "supplier"): 0.7, ("customer", "supplier"): 0.3}
    return TypedPopularityRanker(factors, rounds).scores(cut(typed_links(spark, sf_dir), "typed"))


