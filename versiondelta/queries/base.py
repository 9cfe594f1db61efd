"""The decorator that registers queries, the small track as frames, and the oracles' common prefix."""

from __future__ import annotations

from collections.abc import Callable
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import classify, sources, testbed, xref
from ..candidates import similar_sets
from ..similarity import shared_neighbours
from ..spec import RunSpec
from ..storage import written
from ..textnorm import ADJECTIVES, tokens

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(key: str, sql: str | None = None):
    def keep(f):
        QUERIES[key] = f
        if sql:
            ORACLES[key] = sql
        return f

    return keep


class Track:
    """A testbed over small ontologies: entities, labels, gold, both versions, facts and scorers."""

    def __init__(self, spark: SparkSession, sf_dir: str, *ontos: str, spec: RunSpec = RunSpec(), drift: int = 0) -> None:
        """``drift``: up to how many basis points of an updated entity's instances the new version has lost."""
        self.spark, self.sf_dir, self.ontos, self.spec, self.drift = spark, sf_dir, ontos, spec, drift

    @cached_property
    def ents(self) -> DataFrame:
        return written(sources.vocabulary(self.spark, self.sf_dir, *self.ontos), "entities")

    @cached_property
    def labels(self) -> DataFrame:
        return written(testbed.labelled(self.ents, testbed.synonyms_from_names(self.ents), self.spec), "labels")

    @cached_property
    def gold(self) -> DataFrame:
        return testbed.gold(self.labels)

    @cached_property
    def old(self) -> DataFrame:
        return testbed.versions(self.labels)[0]

    @cached_property
    def new(self) -> DataFrame:
        return testbed.versions(self.labels)[1]

    @cached_property
    def triples(self) -> DataFrame:
        return sources.vocabulary_triples(self.spark, self.sf_dir, *self.ontos)

    @cached_property
    def old_facts(self) -> DataFrame:
        """(e, p, x): instances of the old version's entities, as neighbours."""
        return written(testbed.build_old(self.triples, self.labels).filter("o_is_iri").select(F.col("o").alias("e"), "p", F.col("s").alias("x")), "facts")

    @cached_property
    def new_facts(self) -> DataFrame:
        built = testbed.build_new(self.triples, self.labels).filter("o_is_iri").select("onto", F.col("o").alias("e"), "p", F.col("s").alias("x"))
        if self.drift:
            renamed = self.labels.filter("change = 'update'").select("onto", F.col("e_new").alias("e"), F.lit(True).alias("moved"))
            lost = testbed.drifted(str(self.spec.seed), F.col("e"), F.col("x"), self.drift)
            built = built.join(renamed, ["onto", "e"], "left").filter(F.col("moved").isNull() | ~lost)
        return written(built.select("e", "p", "x"), "facts")

    def by_structure(self, old: DataFrame, new: DataFrame) -> DataFrame:
        """Scores of residual entities by the instances they share."""
        a = self.old_facts.join(old.select("e").distinct(), "e", "left_semi")
        b = self.new_facts.join(new.select("e").distinct(), "e", "left_semi")
        found = shared_neighbours(a, b).select("e1", "e2", F.least("score_ppm", F.lit(999_999)).cast("long").alias("score_ppm"))
        named = found.join(old.select("onto", F.col("e").alias("e1")), "e1").join(new.select(F.col("onto").alias("onto2"), F.col("e").alias("e2")), "e2")
        return named.filter("onto = onto2").select("onto", "e1", "e2", "score_ppm")

    def by_name(self, old: DataFrame, new: DataFrame, threshold_ppm: int = 1) -> DataFrame:
        """Scores of residual entities by the tokens of their names, from the threshold on."""
        return similar_sets(old.select("onto", "e", tokens(F.col("name")).alias("t")), new.select("onto", "e", tokens(F.col("name")).alias("t")), threshold_ppm)

    def diff(self, scorer: str = "structure", spec: RunSpec | None = None) -> DataFrame:
        spec = spec or self.spec
        by = self.by_structure if scorer == "structure" else lambda a, b: self.by_name(a, b, spec.threshold_ppm)
        return classify.version_diff(self.old, self.new, by, spec)

    def xref(self, coverage: int = 10_000) -> DataFrame:
        return xref.from_testbed(xref.reference_of(self.ents), self.labels, RunSpec(seed=self.spec.seed, coverage=coverage))


def part_names(spark: SparkSession, sf_dir: str, spec: RunSpec = RunSpec(), drift: int = 0) -> Track:
    return Track(spark, sf_dir, "partname", spec=spec, drift=drift)


def all_small(spark: SparkSession, sf_dir: str, spec: RunSpec = RunSpec(), drift: int = 0) -> Track:
    return Track(spark, sf_dir, spec=spec, drift=drift)


def _draw(salt: str, e: str, modulus: int) -> str:
    return f"(('0x' || substr(md5('{salt}|' || {e}), 1, 8))::BIGINT % {modulus})"


def _vocabulary(*ontos: str) -> str:
    rows = [
        f"SELECT DISTINCT '{onto}' AS onto, '{prefix}' || {c} AS e, '{kind}' AS kind, {c} AS name FROM {t} WHERE {c} IS NOT NULL"
        for onto, t, c, prefix, kind, _, _ in sources.VOCABULARY
        if not ontos or onto in ontos
    ]
    return " UNION ALL ".join(rows)


def _facts(*ontos: str) -> str:
    rows = [
        f"SELECT DISTINCT '{onto}' AS onto, '{t}:' || {key} AS x, '{p}' AS p, '{prefix}' || {c} AS e FROM {t} WHERE {c} IS NOT NULL AND {key} IS NOT NULL"
        for onto, t, c, prefix, _, p, key in sources.VOCABULARY
        if not ontos or onto in ontos
    ]
    return " UNION ALL ".join(rows)


def _kept(seed: int, e: str, x: str, drift: int) -> str:
    return f"{_draw(f'{seed}n', f"{e} || '|' || {x}", 10000)} >= {_draw(f'{seed}v', e, drift)}"


def prefix(*ontos: str, seed: int = 42, weights: tuple[int, int, int, int] = (7000, 1000, 1000, 1000), drift: int = 0) -> str:
    """CTEs vocab, adj, syn, drawn, labels, gold, olde, newe, facts, oldf, newf; ends with a comma."""
    r, u, a, _ = weights
    pairs = ", ".join(f"('{x}', '{y}')" for x, y in ADJECTIVES.items())
    return f"""WITH vocab AS ({_vocabulary(*ontos)}),
adj(was, now) AS (VALUES {pairs}),
syn AS (SELECT onto, e, split_part(e, '/', 1) || '/' || now || substr(name, length(was) + 1) AS e_new FROM vocab JOIN adj ON split_part(name, ' ', 1) = was),
drawn AS (SELECT v.*, {_draw(str(seed), "e", 10000)} AS u FROM vocab v),
d1 AS (SELECT drawn.*, CASE WHEN u < {r} THEN 'remain' WHEN u < {r + u} THEN 'update' WHEN u < {r + u + a} THEN 'add' ELSE 'delete' END AS drawn_class, syn.e_new FROM drawn LEFT JOIN syn USING (onto, e)),
d2 AS (SELECT d1.*, (EXISTS (SELECT 1 FROM vocab v WHERE v.onto = d1.onto AND v.e = d1.e_new)) AS taken, count(*) FILTER (drawn_class = 'update' AND e_new IS NOT NULL) OVER (PARTITION BY onto, coalesce(e_new, e)) AS rivals FROM d1),
labels0 AS (SELECT onto, e, name, CASE WHEN drawn_class = 'update' AND (e_new IS NULL OR taken OR rivals > 1) THEN ['remain', 'add', 'delete'][{_draw(f"{seed}r", "e", 3)} + 1] ELSE drawn_class END AS change, e_new FROM d2),
labels AS (SELECT onto, e, name, change, CASE WHEN change = 'update' THEN e_new END AS e_new FROM labels0),
gold AS (SELECT change, onto, CASE WHEN change <> 'add' THEN e END AS e1, CASE WHEN change = 'update' THEN e_new WHEN change <> 'delete' THEN e END AS e2 FROM labels),
olde AS (SELECT onto, e, split_part(e, '/', -1) AS name FROM labels WHERE change <> 'add'),
newe AS (SELECT DISTINCT onto, coalesce(e_new, e) AS e, split_part(coalesce(e_new, e), '/', -1) AS name FROM labels WHERE change <> 'delete'),
facts AS ({_facts(*ontos)}),
oldf AS (SELECT facts.onto, facts.e, p, x FROM facts JOIN labels ON labels.onto = facts.onto AND labels.e = facts.e WHERE change <> 'add'),
newf AS (SELECT DISTINCT facts.onto, coalesce(e_new, facts.e) AS e, p, x FROM facts JOIN labels ON labels.onto = facts.onto AND labels.e = facts.e WHERE change <> 'delete'{f" AND (change <> 'update' OR {_kept(seed, 'e_new', 'x', drift)})" if drift else ""}),
rem AS (SELECT o.onto, o.e FROM olde o JOIN newe n ON n.onto = o.onto AND n.e = o.e),
oldr AS (SELECT o.* FROM olde o WHERE NOT EXISTS (SELECT 1 FROM newe n WHERE n.onto = o.onto AND n.e = o.e)),
newr AS (SELECT n.* FROM newe n WHERE NOT EXISTS (SELECT 1 FROM olde o WHERE n.onto = o.onto AND n.e = o.e)),"""


TOKENS = "list_distinct(list_filter(string_split(lower(trim(regexp_replace(regexp_replace({0}, '([a-z0-9])([A-Z])', '\\1 \\2', 'g'), '[^A-Za-z0-9]+', ' ', 'g'))), ' '), lambda x: x <> ''))"


def token_ppm(a: str, b: str) -> str:
    x, y = TOKENS.format(a), TOKENS.format(b)
    both = f"len(list_intersect({x}, {y}))"
    return f"CASE WHEN len({x}) + len({y}) - {both} > 0 THEN ({both} * 1000000) // (len({x}) + len({y}) - {both}) ELSE 0 END"


#: Residual pairs scored by shared instances, and by name tokens.
STRUCTURE = """
sc0 AS (SELECT o.onto, o.e AS e1, n.e AS e2, count(*) AS c FROM oldf o JOIN newf n ON n.onto = o.onto AND n.p = o.p AND n.x = o.x
        WHERE o.e IN (SELECT e FROM oldr) AND n.e IN (SELECT e FROM newr) GROUP BY ALL),
sized1 AS (SELECT e, count(*) AS n FROM oldf GROUP BY e), sized2 AS (SELECT e, count(*) AS n FROM newf GROUP BY e),
scored AS (SELECT onto, e1, e2, least((c * 1000000) // (a.n + b.n - c), 999999)::BIGINT AS score_ppm FROM sc0 JOIN sized1 a ON a.e = e1 JOIN sized2 b ON b.e = e2),"""
BY_NAME = f"""
scored AS (SELECT * FROM (SELECT o.onto, o.e AS e1, n.e AS e2, least({token_ppm("o.name", "n.name")}, 999999)::BIGINT AS score_ppm FROM oldr o JOIN newr n ON n.onto = o.onto) WHERE score_ppm > 0),"""


def resolved(threshold: int = 900_000, k: int = 3, source: str = "scored", name: str = "upd") -> str:
    """CTE ``name``: top-k per e1, threshold, mutual best."""
    return f"""
{name}_k AS (SELECT onto, e1, e2, score_ppm FROM (SELECT *, row_number() OVER (PARTITION BY onto, e1 ORDER BY score_ppm DESC, e2) AS r FROM {source} WHERE score_ppm >= {threshold}) WHERE r <= {k}),
{name} AS (SELECT onto, e1, e2, score_ppm FROM (SELECT *, row_number() OVER (PARTITION BY onto, e1 ORDER BY score_ppm DESC, e2) AS r1, row_number() OVER (PARTITION BY onto, e2 ORDER BY score_ppm DESC, e1) AS r2 FROM {name}_k) WHERE r1 = 1 AND r2 = 1),"""


def classes(upd: str = "upd", name: str = "changes", old: str = "olde", new: str = "newe", same: str = "rem") -> str:
    """CTE ``name``: the four classes from remain and update."""
    return f"""
{name}_m AS (SELECT 'remain' AS change, onto, e AS e1, e AS e2, 1000000::BIGINT AS score_ppm FROM {same} UNION ALL SELECT 'update', onto, e1, e2, score_ppm FROM {upd}),
{name} AS (SELECT * FROM {name}_m
  UNION ALL SELECT 'delete', onto, e, NULL, NULL FROM {old} o WHERE NOT EXISTS (SELECT 1 FROM {name}_m m WHERE m.onto = o.onto AND m.e1 = o.e)
  UNION ALL SELECT 'add', onto, NULL, e, NULL FROM {new} n WHERE NOT EXISTS (SELECT 1 FROM {name}_m m WHERE m.onto = n.onto AND m.e2 = n.e))"""


def measures(by: str, pred: str = "changes", gold: str = "gold", keys: str = "e1, e2") -> str:
    """A select of pred, gold, hit and the three measures per ``by``."""
    cols = [c.strip() for c in f"{by}, {keys}".split(",")]
    on = " AND ".join(f"p.{c} IS NOT DISTINCT FROM g.{c}" for c in cols)
    out = ", ".join(f"coalesce(p.{c}, g.{c}) AS {c}" for c in by.split(", "))
    return f"""SELECT {by}, pred, gold, hit, round(hit::DOUBLE / nullif(pred, 0), 6) AS precision, round(hit::DOUBLE / nullif(gold, 0), 6) AS recall, round(2.0::DOUBLE * hit / nullif(pred + gold, 0), 6) AS f1 FROM (
SELECT {by}, count(*) FILTER (ip IS NOT NULL) AS pred, count(*) FILTER (ig IS NOT NULL) AS gold, count(*) FILTER (ip IS NOT NULL AND ig IS NOT NULL) AS hit FROM (
SELECT {out}, p.ip, g.ig FROM (SELECT DISTINCT {by}, {keys}, 1 AS ip FROM {pred}) p FULL JOIN (SELECT DISTINCT {by}, {keys}, 1 AS ig FROM {gold}) g ON {on}) GROUP BY {by})"""
