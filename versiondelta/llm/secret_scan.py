"""Secret scan (operator 4), native expressions only.

Three base patterns give spans per kind; a fourth kind, ``markov``, comes from two character
Markov models (first order, additive smoothing), one of random strings and one of ordinary
identifiers, trained from labelled samples: generated random strings in hexadecimal, base-64 and
upper-case alphabets, and the words of at most ``ModelSpec.documents`` documents labelled as good
(in their own, upper and capitalised case). A run of 20 or more token characters is a secret if the log-likelihood
ratio summed over its transitions exceeds ``threshold`` (the log of the prior odds against a
secret) and it overlaps no base span.

Positions are code points, ends exclusive. They come from the lengths of the pieces between
matches, so no position is looked for twice. Null text is empty; an empty text has no spans
(``base_sha256`` of the empty string); repeated rows each give a row; with no labelled documents
the ordinary model is uniform.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import let, running, table, words_of

# The three base patterns and the least sizes of a match.
ASSIGN = r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{16,}"
HEX = r"[0-9a-f]{24,}"
LEAST_VALUE = 6
KINDS = ("assign", "access", "hex", "markov")

TOKEN = r"[A-Za-z0-9+/_=-]{20,}"
#: Token characters have codes from 43 (plus sign) to 122.
LEAST_CODE, CODES = 43, 80

SPAN = T.ArrayType(T.StructType([T.StructField("start", T.IntegerType()), T.StructField("kind", T.IntegerType()), T.StructField("end", T.IntegerType())]))


@dataclass(frozen=True)
class ModelSpec:
    documents: int = 2000
    random_strings: int = 3000
    smoothing: float = 0.5
    threshold: float = 12.0


def located(text: Column, pattern: str, kind: int, keep: Column | None = None) -> Column:
    """Spans of all non-overlapping matches; ``keep``: an array, with a boolean for each match."""

    def placed(hits: Column) -> Column:
        gaps = F.split(text, pattern, -1)
        lengths = F.transform(F.arrays_zip(gaps.alias("g"), hits.alias("h")), lambda x: F.length(x["g"]) + F.coalesce(F.length(x["h"]), F.lit(0)))
        spans = let(
            running(lengths),
            lambda starts: let(
                gaps,
                lambda gap: F.transform(
                    hits,
                    lambda h, i: F.struct(
                        (F.get(starts, i) + F.length(F.get(gap, i))).alias("start"),
                        F.lit(kind).alias("kind"),
                        (F.get(starts, i) + F.length(F.get(gap, i)) + F.length(h)).alias("end"),
                    ),
                ),
            ),
        )
        if keep is not None:
            spans = let(keep, lambda ok: F.filter(spans, lambda _, i: F.get(ok, i)))
        return F.when(F.size(hits) == 0, F.array().cast(SPAN)).otherwise(spans.cast(SPAN))

    return let(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), placed)


def base_spans(text: Column) -> Column:
    long_enough = F.transform(F.regexp_extract_all(text, F.lit(ASSIGN), F.lit(2)), lambda v: F.length(v) >= LEAST_VALUE)
    return F.array_sort(F.concat(located(text, ASSIGN, 0, long_enough), located(text, ACCESS, 1), located(text, HEX, 2)))


def transitions(token: Column) -> Column:
    """Index ``CODES * previous + next`` of every adjacent pair of token characters."""
    codes = F.transform(F.split(token, ""), lambda c: F.ascii(c) - LEAST_CODE)
    return let(codes, lambda a: F.transform(F.slice(a, F.lit(2), F.greatest(F.size(a) - 1, F.lit(0))), lambda c, i: F.get(a, i) * CODES + c))


def labelled_samples(docs: DataFrame, labels: DataFrame, spec: ModelSpec = ModelSpec()) -> DataFrame:
    """(token, is_random): the bounded training sample of both models."""
    n = F.col("id").cast("string")
    digest = F.sha2(n, 256)
    made = docs.sparkSession.range(spec.random_strings).select(
        F.explode(F.array(digest, F.base64(F.unhex(digest)), F.translate(F.upper(F.sha2(F.concat(n, F.lit("u")), 256)), "0123456789", "GHIJKLMNOP"), F.upper(F.substring(F.base64(F.unhex(digest)), 1, 24)))).alias("token"),
        F.lit(True).alias("is_random"),
    )
    good = labels.filter("quality >= 1 and doc_id is not null").select(F.col("doc_id").alias("good_id")).distinct().orderBy(F.xxhash64("good_id"), "good_id").limit(spec.documents)
    words = docs.select("doc_id", "text").join(F.broadcast(good), F.col("doc_id") == F.col("good_id"), "left_semi").select(F.explode(words_of(F.col("text"))).alias("word"))
    plain = words.select(F.explode(F.array("word", F.upper("word"), F.initcap("word"))).alias("token")).filter(F.col("token").rlike("^[A-Za-z0-9+/_=-]+$") & ~F.col("token").rlike("[0-9]{3}|[0-9a-f]{24}"))
    return made.unionByName(plain.select("token", F.lit(False).alias("is_random")))


def trained(samples: DataFrame, spec: ModelSpec = ModelSpec()) -> DataFrame:
    """One row: an array of the log-likelihood ratio of each of the CODES * CODES transitions."""
    counts = samples.select("is_random", F.explode(transitions(F.col("token"))).alias("pair")).groupBy("pair").agg(F.count_if("is_random").alias("r"), F.count_if(~F.col("is_random")).alias("o"))
    grid = samples.sparkSession.range(CODES * CODES).select(F.col("id").cast("int").alias("cell"))
    full = grid.join(counts, F.col("cell") == F.col("pair"), "left").select("cell", F.coalesce("r", F.lit(0)).alias("r"), F.coalesce("o", F.lit(0)).alias("o"))
    cells = full.groupBy(F.floor(F.col("cell") / CODES).alias("before")).agg(F.sum("r").alias("rs"), F.sum("o").alias("os"), F.collect_list(F.struct("cell", "r", "o")).alias("row"))
    probability = lambda n, total: F.log((n + spec.smoothing) / (total + spec.smoothing * 67))
    scored = cells.select(F.explode(F.transform("row", lambda x: F.struct(x["cell"].alias("cell"), (probability(x["r"], F.col("rs")) - probability(x["o"], F.col("os"))).alias("llr")))).alias("x"))
    return scored.agg(F.transform(F.array_sort(F.collect_list("x")), lambda x: F.round(x["llr"], 4)).alias("ratios"))


def is_secret(model: DataFrame, spec: ModelSpec = ModelSpec()) -> Callable[[Column], Column]:
    """The decision on a token. The model, of fixed size, is read once and becomes a constant of the plan."""
    ratios = F.from_json(F.lit(model.select(F.to_json("ratios")).first()[0]), "array<double>")
    return lambda token: F.aggregate(transitions(token), F.lit(0.0), lambda acc, p: acc + F.get(ratios, p)) > spec.threshold


def markov_spans(text: Column, secret: Callable[[Column], Column]) -> Column:
    return located(text, TOKEN, 3, F.transform(F.regexp_extract_all(text, F.lit(TOKEN), F.lit(0)), secret))


def scanned(docs: DataFrame, model: DataFrame, id_col: str = "doc_id", text_col: str = "text", spec: ModelSpec = ModelSpec()) -> DataFrame:
    """Every document with its ``base`` and ``extra`` span arrays (start, kind, end)."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    first = docs.select(F.col(id_col).alias("doc_id"), base_spans(text).alias("base"), markov_spans(text, is_secret(model, spec)).alias("found"))
    apart = F.filter("found", lambda x: ~F.exists("base", lambda b: (b["start"] < x["end"]) & (x["start"] < b["end"])))
    return first.select("doc_id", "base", apart.alias("extra"))


def span_text(spans: Column) -> Column:
    name = lambda k: F.element_at(F.array(*[F.lit(x) for x in KINDS]), k + 1)
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", name(x["kind"]), x["start"], x["end"])), ",")


def summarised(found: DataFrame) -> DataFrame:
    number = lambda k: F.size(F.filter("base", lambda x: x["kind"] == k)).cast("long")
    return found.select(
        "doc_id",
        number(0).alias("n_assign"),
        number(1).alias("n_access"),
        number(2).alias("n_hex"),
        F.sha2(span_text(F.col("base")), 256).alias("base_sha256"),
        span_text(F.array_sort(F.concat("base", "extra"))).alias("spans"),
        F.size("extra").cast("long").alias("n_markov"),
    )


def model_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    return trained(labelled_samples(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")))


def op4_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return summarised(scanned(table(spark, sf_dir, "documents"), model_of(spark, sf_dir)))


def redacted(docs: DataFrame, model: DataFrame, mark: str = "[secret]", spec: ModelSpec = ModelSpec()) -> DataFrame:
    """``docs`` with every base and Markov span of ``text`` replaced by ``mark`` and ``n_chars`` renewed.

    Overlapping spans are merged first; all other columns stay.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    spans = F.array_sort(F.concat(base_spans(text), markov_spans(text, is_secret(model, spec))))
    zero = F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("out"))

    def step(acc: Column, x: Column) -> Column:
        piece = F.substring(text, acc["at"] + 1, F.greatest(x["start"] - acc["at"], F.lit(0)))
        fresh = x["start"] >= acc["at"]
        return F.struct(
            F.greatest(acc["at"], x["end"]).alias("at"),
            F.when(fresh, F.array_append(acc["out"], F.concat(piece, F.lit(mark)))).otherwise(acc["out"]).alias("out"),
        )

    def cut(all_spans: Column) -> Column:
        joined = F.aggregate(all_spans, zero, step, lambda acc: F.concat(F.array_join(acc["out"], ""), F.substring(text, acc["at"] + 1, F.length(text))))
        return F.when(F.size(all_spans) == 0, F.col("text")).otherwise(joined)

    clean = let(spans, cut)
    return docs.withColumn("text", clean).withColumn("n_chars", F.length("text").cast("long"))


QUERIES = {"op4_secret_scan": op4_secret_scan}
SQL = {"op4_secret_scan": None}
