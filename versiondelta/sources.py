"""Scans with explicit columns, and the tables seen as entities and triples."""

from __future__ import annotations

import functools

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

_L, _I, _D, _S, _T = T.LongType(), T.IntegerType(), T.DoubleType(), T.StringType(), T.TimestampNTZType()
SCHEMAS: dict[str, list[tuple[str, T.DataType]]] = {
    "region": [("r_regionkey", _I), ("r_name", _S)],
    "nation": [("n_nationkey", _I), ("n_name", _S), ("n_regionkey", _I)],
    "customer": [("c_custkey", _L), ("c_name", _S), ("c_nationkey", _I), ("c_acctbal", _D), ("c_mktsegment", _S)],
    "supplier": [("s_suppkey", _L), ("s_name", _S), ("s_nationkey", _I), ("s_acctbal", _D)],
    "part": [("p_partkey", _L), ("p_name", _S), ("p_brand", _S), ("p_type", _S), ("p_size", _I), ("p_retailprice", _D)],
    "orders": [("o_orderkey", _L), ("o_custkey", _L), ("o_orderstatus", _S), ("o_totalprice", _D), ("o_orderdate", _T), ("o_orderpriority", _S)],
    "lineitem": [
        ("l_orderkey", _L), ("l_partkey", _L), ("l_suppkey", _L), ("l_linenumber", _I), ("l_quantity", _D), ("l_extendedprice", _D),
        ("l_discount", _D), ("l_tax", _D), ("l_returnflag", _S), ("l_linestatus", _S), ("l_shipdate", _T),
    ],
    "events": [("event_id", _L), ("ts", _T), ("user_id", _L), ("event_type", _S), ("value", _D), ("props", _S)],
    "documents": [("doc_id", _L), ("text", _S), ("lang", _S), ("source", _S), ("n_chars", _L)],
    "labels": [("doc_id", _L), ("quality", _I), ("toxic", _I)],
    "benchmark": [("item_id", _L), ("text", _S)],
    "embeddings": [("vec_id", _L), ("embedding", T.ArrayType(T.FloatType())), ("label", _I)],
    "pages": [("page_id", _L), ("url", _S), ("html", _S)],
    "conversations": [("conv_id", _L), ("turn", _L), ("role", _S), ("text", _S)],
}


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables, by its stated schema; the reader prunes columns and takes filters."""
    return spark.read.schema(T.StructType([T.StructField(n, t) for n, t in SCHEMAS[name]])).parquet(f"{sf_dir}/{name}.parquet")


#: ontology: (table, column, prefix, kind, predicate, key column of the instance that carries it)
VOCABULARY = (
    ("geo", "region", "r_name", "geo/", "region", "called", "r_regionkey"),
    ("geo", "nation", "n_name", "geo/", "nation", "called", "n_nationkey"),
    ("partname", "part", "p_name", "part/", "name", "named", "p_partkey"),
    ("brandtype", "part", "p_brand", "brand/", "brand", "hasBrand", "p_partkey"),
    ("brandtype", "part", "p_type", "type/", "type", "hasType", "p_partkey"),
    ("segment", "customer", "c_mktsegment", "segment/", "segment", "inSegment", "c_custkey"),
    ("ordervocab", "orders", "o_orderpriority", "priority/", "priority", "hasPriority", "o_orderkey"),
    ("ordervocab", "orders", "o_orderstatus", "status/", "status", "hasStatus", "o_orderkey"),
    ("linevocab", "lineitem", "l_returnflag", "returnflag/", "flag", "hasFlag", "l_orderkey"),
    ("linevocab", "lineitem", "l_linestatus", "linestatus/", "linestatus", "hasLineStatus", "l_orderkey"),
    ("eventvocab", "events", "event_type", "event/", "event", "ofType", "event_id"),
)


def _union(frames: list[DataFrame]) -> DataFrame:
    return functools.reduce(DataFrame.unionByName, frames)


def vocabulary(spark: SparkSession, sf_dir: str, *ontos: str) -> DataFrame:
    """(onto, e, kind, name): entities of the small ontologies, all in one plan."""
    parts = [
        load(spark, sf_dir, t).select(F.lit(onto).alias("onto"), F.concat(F.lit(prefix), c).alias("e"), F.lit(kind).alias("kind"), F.col(c).alias("name")).filter(F.col("name").isNotNull()).distinct()
        for onto, t, c, prefix, kind, _, _ in VOCABULARY
        if not ontos or onto in ontos
    ]
    return _union(parts)


def vocabulary_triples(spark: SparkSession, sf_dir: str, *ontos: str) -> DataFrame:
    """(onto, s, p, o, o_is_iri): instance triples of the small ontologies and a declaration per entity."""
    used = [v for v in VOCABULARY if not ontos or v[0] in ontos]
    facts = [
        load(spark, sf_dir, t)
        .select(F.lit(onto).alias("onto"), F.concat(F.lit(f"{t}:"), F.col(key).cast("string")).alias("s"), F.lit(p).alias("p"), F.concat(F.lit(prefix), c).alias("o"), F.lit(True).alias("o_is_iri"))
        .filter(F.col("o").isNotNull() & F.col("s").isNotNull())
        for onto, t, c, prefix, _, p, key in used
    ]
    stated = vocabulary(spark, sf_dir, *ontos).select("onto", F.col("e").alias("s"), F.lit("type").alias("p"), F.col("kind").alias("o"), F.lit(False).alias("o_is_iri"))
    return _union([*facts, stated]).distinct()


def medium(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(onto, e, name, label): rows of part, customer and supplier as code-named entities with annotations."""
    nation = F.broadcast(load(spark, sf_dir, "nation").select("n_nationkey", "n_name"))
    part = load(spark, sf_dir, "part").select(F.lit("part").alias("onto"), F.concat(F.lit("part/"), F.col("p_partkey")).alias("e"), F.col("p_partkey").cast("string").alias("name"), F.col("p_name").alias("label"))
    customer = (
        load(spark, sf_dir, "customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey"))
        .select(F.lit("customer").alias("onto"), F.concat(F.lit("customer/"), F.col("c_custkey")).alias("e"), F.col("c_name").alias("name"), F.concat_ws(" ", F.lower("c_mktsegment"), F.lower("n_name")).alias("label"))
    )
    supplier = (
        load(spark, sf_dir, "supplier").join(nation, F.col("s_nationkey") == F.col("n_nationkey"))
        .select(F.lit("supplier").alias("onto"), F.concat(F.lit("supplier/"), F.col("s_suppkey")).alias("e"), F.col("s_name").alias("name"), F.lower("n_name").alias("label"))
    )
    return _union([part, customer, supplier])


def medium_facts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(onto, e, p, o): the properties that describe a medium entity."""
    spec = {
        "part": ("p_partkey", "part/", ("p_name", "p_brand", "p_type", "p_size", "p_retailprice")),
        "customer": ("c_custkey", "customer/", ("c_nationkey", "c_acctbal", "c_mktsegment")),
        "supplier": ("s_suppkey", "supplier/", ("s_nationkey", "s_acctbal")),
    }
    parts = []
    for t, (key, prefix, columns) in spec.items():
        pairs = F.explode(F.array(*[F.struct(F.lit(c).alias("p"), F.col(c).cast("string").alias("o")) for c in columns])).alias("x")
        parts.append(load(spark, sf_dir, t).select(F.lit(t).alias("onto"), F.concat(F.lit(prefix), F.col(key)).alias("e"), pairs).select("onto", "e", "x.p", "x.o").filter("o is not null"))
    return _union(parts)


def order_triples(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(s, p, o): who placed an order, and which parts and suppliers its lines name."""
    orders = load(spark, sf_dir, "orders").select(F.concat(F.lit("order/"), F.col("o_orderkey")).alias("s"), F.lit("placedBy").alias("p"), F.concat(F.lit("customer/"), F.col("o_custkey")).alias("o"))
    line = load(spark, sf_dir, "lineitem").select(
        F.concat(F.lit("order/"), F.col("l_orderkey")).alias("s"),
        F.explode(F.array(F.struct(F.lit("hasPart").alias("p"), F.concat(F.lit("part/"), F.col("l_partkey")).alias("o")), F.struct(F.lit("suppliedBy").alias("p"), F.concat(F.lit("supplier/"), F.col("l_suppkey")).alias("o")))).alias("x"),
    )
    return orders.unionByName(line.select("s", "x.p", "x.o")).distinct()


def order_facts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(e, t): the facts "p o" of ``order_triples`` by their order, in one shuffle of keys as numbers."""
    empty = lambda c: F.lit(None).cast("long").alias(c)
    orders = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("k"), F.lit(True).alias("placed"), F.col("o_custkey").alias("a"), empty("b"))
    line = load(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("k"), F.lit(False).alias("placed"), F.col("l_partkey").alias("a"), F.col("l_suppkey").alias("b"))
    said = lambda p, kind, c: F.concat_ws(" ", F.lit(p), F.concat(F.lit(kind), c))
    facts = F.transform("x", lambda r: F.when(r.placed, F.array(said("placedBy", "customer/", r.a))).otherwise(F.array(said("hasPart", "part/", r.a), said("suppliedBy", "supplier/", r.b))))
    return orders.unionByName(line).groupBy("k").agg(F.collect_set(F.struct("placed", "a", "b")).alias("x")).select(F.concat(F.lit("order/"), F.col("k")).alias("e"), F.array_distinct(F.flatten(facts)).alias("t"))


def hierarchy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(child, parent): nation in region, region in the world."""
    r, n = load(spark, sf_dir, "region"), load(spark, sf_dir, "nation")
    inner = n.join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey")).select(F.concat(F.lit("geo/"), "n_name").alias("child"), F.concat(F.lit("geo/"), "r_name").alias("parent"))
    return inner.unionByName(r.select(F.concat(F.lit("geo/"), "r_name").alias("child"), F.lit("geo/WORLD").alias("parent")))


def read_ntriples(spark: SparkSession, path: str) -> DataFrame:
    """(s, p, o, o_is_iri) from lines ``<s> <p> <o> .`` or ``<s> <p> "literal" .``; other lines are dropped."""
    line = r'^<([^>]*)>\s+<([^>]*)>\s+(?:<([^>]*)>|"((?:[^"\\]|\\.)*)"\S*)\s*\.\s*$'
    got = lambda k: F.regexp_extract("value", line, k)
    rows = spark.read.text(path).filter(F.col("value").rlike(line))
    return rows.select(got(1).alias("s"), got(2).alias("p"), F.when(got(3) != "", got(3)).otherwise(got(4)).alias("o"), (got(3) != "").alias("o_is_iri"))


def read_alignment(spark: SparkSession, path: str) -> DataFrame:
    """(e1, e2, rel, conf) from an alignment file whose rows are ``Cell`` elements."""
    schema = "entity1 string, entity2 string, relation string, measure double"
    return spark.read.format("xml").option("rowTag", "Cell").schema(schema).load(path).select(F.col("entity1").alias("e1"), F.col("entity2").alias("e2"), F.col("relation").alias("rel"), F.col("measure").alias("conf"))


def write_alignment(al: DataFrame, path: str) -> None:
    """The counterpart of ``read_alignment``."""
    al.select(F.col("e1").alias("entity1"), F.col("e2").alias("entity2"), F.col("rel").alias("relation"), F.col("conf").alias("measure")).write.format("xml").option("rootTag", "Alignment").option("rowTag", "Cell").save(path)


def read_log(spark: SparkSession, path: str, fmt: str) -> DataFrame:
    """(seq, ts, op, e1, e2): a change log in json or csv."""
    reader = spark.read.schema("seq long, ts timestamp, op string, e1 string, e2 string")
    return reader.json(path) if fmt == "json" else reader.csv(path, header=True)


def save_bucketed(df: DataFrame, name: str, column: str, buckets: int) -> DataFrame:
    """A table shuffled once on ``column``: later joins on it need no exchange."""
    df.write.mode("overwrite").format("parquet").bucketBy(buckets, column).sortBy(column).saveAsTable(name)
    return df.sparkSession.table(name)
