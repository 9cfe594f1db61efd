"""Quality classifier by hierarchical empirical Bayes (operator 8), native expressions.

1. Document evidence: every text's features are cut into bins; the log-likelihood ratio of good
   against bad of each bin is counted over all labelled documents (additive smoothing).
2. A document's own probability is its label where it has one, else evidence plus global log odds.
3. Those probabilities are summed per path and, from the paths, per host (grouped aggregation). How many documents a
   prior is worth comes from the data, by analysis of variance: the variance of documents within their path over that of host
   means about the global mean, and over that of path means about their host's, both net of what sampling alone would show. A host's
   posterior is shrunk toward the global mean, a path's toward its host: sparse sites keep the prior.
4. The verdict combines evidence and the log odds of the path's posterior without the document itself, at both levels, so that
   no document speaks twice; documents whose probability of being good is under ``threshold`` are rejected.

Edge cases: null or empty text has feature bins of its own (zero words); a null host or path is a
site of its own; without labels every document keeps probability one half and stays; repeated
label rows count once (best quality wins); repeated rows each give a row.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import WHITE, let, table, without, written

# Cut points of each feature; the bin is the number of points exceeded.
FEATURES: dict[str, tuple[float, ...]] = {
    "symbol_rate": (0.0, 0.02, 0.05, 0.1, 0.25, 0.5, 1.0),
    "shout_rate": (0.0, 0.02, 0.05, 0.1, 0.25, 0.5),
    "bar_rate": (0.0, 0.02, 0.05, 0.1, 0.25),
    "upper_share": (0.0, 0.02, 0.05, 0.1, 0.2, 0.4, 0.7),
    "distinct_share": (0.02, 0.05, 0.1, 0.2, 0.3, 0.5, 0.7),
    "word_length": (2.0, 3.0, 4.0, 5.0, 6.0, 8.0, 12.0),
    "n_words": (0.0, 5.0, 20.0, 50.0, 100.0, 300.0, 1000.0),
}


@dataclass(frozen=True)
class BayesSpec:
    threshold: float = 0.2
    smoothing: float = 1.0
    weakest_prior: float = 1.0
    strongest_prior: float = 1e6
    most_broadcast: int = 200_000


def binned(docs: DataFrame, host: Column, path: Column, text_col: str = "text") -> DataFrame:
    """(doc_id, host_key, path_key, bins) of every row of ``docs``; ``bins`` has the bin of every feature."""
    text = F.coalesce(F.col(text_col), F.lit(""))

    def count(spaced: Column) -> Column:
        """``spaced``: the text with every white-space character a space."""
        words = let(F.filter(F.split(spaced, " "), lambda x: x != ""), lambda w: F.struct(F.size(w).alias("n"), F.size(F.array_distinct(w)).alias("distinct")))
        without = lambda c: F.length(F.replace(spaced, F.lit(c), F.lit("")))
        return F.struct(
            words.alias("w"), F.length(spaced).alias("all"), without(" ").alias("solid"), without("!").alias("no_shout"), without("|").alias("no_bar"),
            F.length(F.translate(spaced, "#*$%&<>", "")).alias("no_symbol"), F.length(F.translate(spaced, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "")).alias("no_upper"),
        )

    share = lambda a, b: F.coalesce(F.try_divide(a.cast("double"), b.cast("double")), F.lit(0.0))

    def cut(c: Column) -> Column:
        n = c["w"]["n"]
        value = {
            "symbol_rate": share(c["all"] - c["no_symbol"], n),
            "shout_rate": share(c["all"] - c["no_shout"], n),
            "bar_rate": share(c["all"] - c["no_bar"], n),
            "upper_share": share(c["all"] - c["no_upper"], c["solid"]),
            "distinct_share": share(c["w"]["distinct"], n),
            "word_length": share(c["solid"], n),
            "n_words": n.cast("double"),
        }
        return F.array(*[sum((value[f] > p).cast("int") for p in points) for f, points in FEATURES.items()])

    return docs.select("doc_id", host.alias("host_key"), path.alias("path_key"), let(let(F.translate(text, WHITE, " " * len(WHITE)), count), cut).alias("bins"))


def known_quality(labels: DataFrame) -> DataFrame:
    return labels.filter("doc_id is not null and quality is not null").groupBy(F.col("doc_id").alias("label_id")).agg((F.max("quality") >= 1).alias("good"))


def evidence_table(marked: DataFrame, spec: BayesSpec) -> tuple[float, list[list[float]]]:
    """Global log odds and the log-likelihood ratio of every feature's bins; of fixed size, so read by the driver."""
    rows = (
        marked.filter("good is not null")
        .select("good", F.posexplode("bins").alias("feature", "bin"))
        .groupBy("feature", "bin")
        .agg(F.count_if("good").alias("g"), F.count_if(~F.col("good")).alias("b"))
        .collect()
    )
    counted = {(r.feature, r.bin): (r.g, r.b) for r in rows}
    good, bad = (sum(v[k] for (f, _), v in counted.items() if f == 0) for k in (0, 1))
    a = spec.smoothing

    def ratio(f: int, b: int, bins: int) -> float:
        g, x = counted.get((f, b), (0, 0))
        return math.log((g + a) / (good + a * bins)) - math.log((x + a) / (bad + a * bins))

    return math.log((good + a) / (bad + a)), [[ratio(f, b, len(points) + 1) for b in range(len(points) + 1)] for f, points in enumerate(FEATURES.values())]


def evidence(ratios: list[list[float]]) -> Column:
    """Sum of the ratios of a row's ``bins``."""
    return sum(F.element_at(F.array(*[F.lit(x) for x in row]), F.col("bins")[f] + 1) for f, row in enumerate(ratios))


def logistic(x: Column) -> Column:
    return 1 / (1 + F.exp(-x))


def _strength(between: Column, within: Column, spec: BayesSpec) -> Column:
    """Documents a prior is worth: variance within over variance between, within bounds; without any between, the strongest."""
    ratio = F.when(between > 0, within / between).otherwise(F.lit(spec.strongest_prior))
    return F.greatest(F.lit(spec.weakest_prior), F.least(F.lit(spec.strongest_prior), ratio))


def _net(spread: Column, groups: Column, within: Column, size: Column) -> Column:
    """Variance between groups: their sum of squares less that of ``groups`` degrees of freedom of sampling, per effective row."""
    return F.coalesce(F.try_divide(spread - groups * within, size), F.lit(0.0))


def sites(own: DataFrame, spec: BayesSpec) -> DataFrame:
    """(site_host, site_path, n, s, hn, hs, mu, host_k, path_k, host_posterior, path_posterior) from rows of host_key, path_key, p."""
    paths = own.groupBy("host_key", "path_key").agg(F.count("*").alias("n"), F.sum("p").alias("s"), F.sum(F.col("p") * F.col("p")).alias("q"))
    hosts = paths.groupBy("host_key").agg(F.sum("n").alias("hn"), F.sum("s").alias("hs"), F.sum(F.col("n") * F.col("n") / F.lit(1.0)).alias("nn"), F.sum(F.col("s") * F.col("s") / F.col("n")).alias("sm"), F.sum("q").alias("q"), F.count("*").alias("paths"))
    total = hosts.agg(
        F.sum("hn").alias("rows"), (F.sum("hs") / F.sum("hn")).alias("mu"), F.count("*").alias("hosts"), F.sum("paths").alias("paths"), F.sum("q").alias("q"), F.sum("sm").alias("sm"),
        F.sum(F.col("hs") * F.col("hs") / F.col("hn")).alias("hm"), F.sum(F.col("hn") * F.col("hn") / F.lit(1.0)).alias("hh"), F.sum(F.col("nn") / F.col("hn")).alias("nh"), F.sum("hs").alias("all"),
    )
    c = F.col
    within = F.greatest(F.lit(0.0), F.coalesce(F.try_divide(c("q") - c("sm"), (c("rows") - c("paths")).cast("double")), F.lit(0.0)))
    of_hosts = _net(c("hm") - c("all") * c("mu"), c("hosts") - 1, c("within"), c("rows") - c("hh") / c("rows"))
    of_paths = _net(c("sm") - c("hm"), c("paths") - c("hosts"), c("within"), c("rows") - c("nh"))
    known = written(total.withColumn("within", within).select("mu", _strength(of_hosts, c("within"), spec).alias("host_k"), _strength(of_paths, c("within"), spec).alias("path_k")), "bayes-strength")
    value = {x: known.select(x).scalar() for x in ("mu", "host_k", "path_k")}
    both = paths.join(hosts.select(c("host_key").alias("site_host"), "hn", "hs"), c("host_key").eqNullSafe(c("site_host")))
    both = both.select("site_host", c("path_key").alias("site_path"), "n", "s", "hn", "hs", *[v.alias(x) for x, v in value.items()])
    return both.withColumn("host_posterior", host_posterior(F.lit(0.0), 0)).withColumn("path_posterior", path_posterior(F.lit(0.0), 0))


def host_posterior(p: Column, documents: int) -> Column:
    """The host's share of good documents, shrunk toward the global one, without ``documents`` documents of sum ``p``."""
    return (F.col("hs") - p + F.col("host_k") * F.col("mu")) / (F.col("hn") - documents + F.col("host_k"))


def path_posterior(p: Column, documents: int) -> Column:
    return (F.col("s") - p + F.col("path_k") * host_posterior(p, documents)) / (F.col("n") - documents + F.col("path_k"))


def decided(docs: DataFrame, labels: DataFrame, host: Column, path: Column, spec: BayesSpec = BayesSpec()) -> DataFrame:
    """(doc_id, host_key, path_key, evidence, host_posterior, path_posterior, p_good, kept) of every row; texts are read once."""
    good = known_quality(labels)
    rows = written(binned(docs, host, path).join(good, F.col("doc_id") == F.col("label_id"), "left").drop("label_id"), "bayes-bins")
    odds, ratios = evidence_table(rows.select("bins", "good"), spec)
    p = F.when(F.col("good"), F.lit(1.0)).when(~F.col("good"), F.lit(0.0)).otherwise(logistic(evidence(ratios) + odds))
    posteriors = written(sites(rows.select("host_key", "path_key", p.alias("p")), spec), "bayes-sites")
    if posteriors.count() <= spec.most_broadcast:
        posteriors = F.broadcast(posteriors)
    site = posteriors.drop("host_posterior", "path_posterior")
    both = rows.join(site, F.col("host_key").eqNullSafe(F.col("site_host")) & F.col("path_key").eqNullSafe(F.col("site_path")), "left").withColumn("own", p)
    scored = both.select("doc_id", "host_key", "path_key", evidence(ratios).alias("evidence"), host_posterior(F.col("own"), 1).alias("host_posterior"), path_posterior(F.col("own"), 1).alias("path_posterior"))
    prior = F.least(F.greatest(F.col("path_posterior"), F.lit(1e-6)), F.lit(1 - 1e-6))
    return scored.withColumn("p_good", logistic(F.col("evidence") + F.log(prior / (1 - prior)))).withColumn("kept", F.col("p_good") >= spec.threshold)


def accepted(docs: DataFrame, labels: DataFrame, host: Column, path: Column, spec: BayesSpec = BayesSpec()) -> DataFrame:
    """``docs`` without the documents that are rejected; a ``doc_id`` one of whose rows is kept stays, null ones all stay."""
    verdicts = decided(docs, labels, host, path, spec).filter("doc_id is not null")
    gone = verdicts.groupBy("doc_id").agg(F.max("kept").alias("stays")).filter("not stays").select("doc_id")
    return without(docs, gone, "doc_id", 5 * spec.most_broadcast)


def document_site() -> tuple[Column, Column]:
    """Host and path of ``documents``: the source, and the language within it."""
    return F.col("source"), F.col("lang")


def url_site(url: str = "url") -> tuple[Column, Column]:
    """Host and path of tables with web addresses: the host without ``www.`` or ``m.``, and the first step of the path within it."""
    whole = F.regexp_extract(F.col(url), r"^[a-z]+://(?:www\.|m\.)?([^/?#]*)(/[^/?#]*)?", 0)
    part = lambda k: F.when(whole != "", F.regexp_extract(F.col(url), r"^[a-z]+://(?:www\.|m\.)?([^/?#]*)(/[^/?#]*)?", k))
    return part(1), part(2)


def op8_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decided(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), *document_site())
    return found.select("doc_id", *[F.round(c, 6).alias(c) for c in ("evidence", "host_posterior", "path_posterior", "p_good")], "kept")


def _sql(spec: BayesSpec = BayesSpec()) -> str:
    cuts = lambda v, points: " + ".join(f"({v} > {p})::INT" for p in points)
    value = {
        "symbol_rate": "coalesce(n_symbol::DOUBLE / nullif(n, 0), 0)", "shout_rate": "coalesce(n_shout::DOUBLE / nullif(n, 0), 0)",
        "bar_rate": "coalesce(n_bar::DOUBLE / nullif(n, 0), 0)", "upper_share": "coalesce(n_upper::DOUBLE / nullif(solid, 0), 0)",
        "distinct_share": "coalesce(n_distinct::DOUBLE / nullif(n, 0), 0)", "word_length": "coalesce(solid::DOUBLE / nullif(n, 0), 0)", "n_words": "n::DOUBLE",
    }
    bins = ", ".join(cuts(value[f], points) + f" AS b{i}" for i, (f, points) in enumerate(FEATURES.items()))
    cols = ", ".join(f"b{i}" for i in range(len(FEATURES)))
    widths = ", ".join(f"('b{i}', {len(points) + 1})" for i, points in enumerate(FEATURES.values()))
    only = lambda keep: f"len(regexp_replace(text, '[^{keep}]', '', 'g'))"
    a, lo, hi = spec.smoothing, spec.weakest_prior, spec.strongest_prior
    strength = lambda between: f"greatest({lo}, least({hi}, CASE WHEN {between} > 0 THEN within / ({between}) ELSE {hi} END))"
    net = lambda spread, groups, size: f"coalesce(({spread} - ({groups}) * within) / nullif({size}, 0), 0)"
    return rf"""
WITH src AS (SELECT row_number() OVER () AS rid, doc_id, lang, source, coalesce(text, '') AS text FROM documents),
w AS (SELECT *, list_filter(regexp_split_to_array(text, '[\x20\x09-\x0D]+'), lambda x: x <> '') AS words FROM src),
c AS (SELECT rid, doc_id, lang, source, len(words) AS n, len(list_distinct(words)) AS n_distinct, {only(r"#*$%&<>")} AS n_symbol, {only("!")} AS n_shout,
        {only("|")} AS n_bar, {only("A-Z")} AS n_upper, len(regexp_replace(text, '[\x20\x09-\x0D]', '', 'g')) AS solid FROM w),
b AS (SELECT c.rid, c.doc_id, lang, source, good, {bins} FROM c LEFT JOIN (SELECT doc_id, max(quality) >= 1 AS good FROM labels WHERE quality IS NOT NULL GROUP BY doc_id) l ON l.doc_id = c.doc_id),
long AS (UNPIVOT (SELECT rid, good, {cols} FROM b) ON {cols} INTO NAME f VALUE bin),
tot AS (SELECT count(*) FILTER (good) AS g, count(*) FILTER (NOT good) AS x FROM b),
cnt AS (SELECT f, bin, count(*) FILTER (good) AS g, count(*) FILTER (NOT good) AS x FROM long GROUP BY f, bin),
ratio AS (SELECT cnt.f, bin, ln((cnt.g + {a}) / (tot.g + {a} * k)) - ln((cnt.x + {a}) / (tot.x + {a} * k)) AS r FROM cnt JOIN (VALUES {widths}) AS wd(f, k) ON wd.f = cnt.f, tot),
ev AS (SELECT rid, sum(r) AS evidence FROM long JOIN ratio USING (f, bin) GROUP BY rid),
p AS (SELECT b.rid, b.doc_id, lang, source, evidence, CASE WHEN good THEN 1.0::DOUBLE WHEN NOT good THEN 0.0::DOUBLE ELSE 1 / (1 + exp(-(evidence + ln((tot.g + {a}) / (tot.x + {a}))))) END AS p FROM b JOIN ev ON ev.rid = b.rid, tot),
paths AS (SELECT source, lang, count(*) AS n, sum(p) AS s, sum(p * p) AS q FROM p GROUP BY source, lang),
hosts AS (SELECT source, sum(n)::BIGINT AS hn, sum(s) AS hs, sum(n::DOUBLE * n) AS nn, sum(s * s / n) AS sm, sum(q) AS q, count(*) AS paths FROM paths GROUP BY source),
t AS (SELECT sum(hn)::DOUBLE AS rows, sum(hs) / sum(hn) AS mu, count(*) AS hosts, sum(paths)::DOUBLE AS paths, sum(q) AS q, sum(sm) AS sm, sum(hs * hs / hn) AS hm, sum(hn::DOUBLE * hn) AS hh, sum(nn / hn) AS nh, sum(hs) AS total FROM hosts),
tw AS (SELECT *, greatest(0, coalesce((q - sm) / nullif(rows - paths, 0), 0)) AS within FROM t),
k AS (SELECT mu, {strength(net("hm - total * mu", "hosts - 1", "rows - hh / rows"))} AS hk, {strength(net("sm - hm", "paths - hosts", "rows - nh"))} AS pk FROM tw),
lo AS (SELECT p.doc_id, evidence, p, n, s, pk, (hs - p + hk * mu) / (hn - 1 + hk) AS host_posterior FROM p JOIN paths ON paths.source IS NOT DISTINCT FROM p.source AND paths.lang IS NOT DISTINCT FROM p.lang
      JOIN hosts ON hosts.source IS NOT DISTINCT FROM p.source, k),
pp AS (SELECT *, (s - p + pk * host_posterior) / (n - 1 + pk) AS path_posterior FROM lo),
o AS (SELECT doc_id, evidence, host_posterior, path_posterior, 1 / (1 + exp(-(evidence + ln(least(greatest(path_posterior, 1e-6), 1 - 1e-6) / (1 - least(greatest(path_posterior, 1e-6), 1 - 1e-6)))))) AS p_good FROM pp)
SELECT doc_id, round(evidence, 6) AS evidence, round(host_posterior, 6) AS host_posterior, round(path_posterior, 6) AS path_posterior, round(p_good, 6) AS p_good, p_good >= {spec.threshold} AS kept FROM o"""


QUERIES = {"op8_quality_classifier": op8_quality_classifier}
SQL = {"op8_quality_classifier": _sql()}
