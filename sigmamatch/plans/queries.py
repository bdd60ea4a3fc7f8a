"""The named queries: every method, baseline, measure and workload, with its SQL counterpart."""

from __future__ import annotations

import math
import uuid
from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import bounds, cost
from ..functions.density import log_density_point
from ..operators import baselines, boxindex, identify, measures, quant, versions
from ..operators.tree import build, search
from ..sources import model
from ..sources.io import kept, load, work_dir
from ..sources.workload import F1, F1B, F1D, F2, F2C, PLANE, Recipe
from ..streaming import stream
from . import oracles as o

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
#: Queries taken from the small and from the large data set: the published numbers.
N1, N2 = 100, 500


def named(sql: str | None = None, name: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name or f.__name__] = f
        if sql:
            ORACLES[name or f.__name__] = sql
        return f

    return add


def r6(c: str) -> F.Column:
    return F.round(F.col(c), 6).alias(c)


def both(r: Recipe, spark: SparkSession, sf_dir: str, n: int) -> tuple[DataFrame, DataFrame]:
    return r.pfv(spark, sf_dir), r.queries(spark, sf_dir, n)


# -- building vectors ---------------------------------------------------------------------------
_LONG = "SELECT id, dim, round(mu, 6) AS mu, round(sigma, 6) AS sigma FROM v"


def _long(df: DataFrame) -> DataFrame:
    return model.to_long(df).select("id", F.col("dim").cast("long").alias("dim"), r6("mu"), r6("sigma"))


@named(f"WITH {o.database(F1)} {_LONG}")
def pfv_from_embeddings(spark, sf_dir):
    return _long(F1.pfv(spark, sf_dir))


@named(f"WITH {o.database(F2)} {_LONG}")
def pfv_from_orders(spark, sf_dir):
    return _long(F2.pfv(spark, sf_dir))


@named(f"WITH {o.database(F1B)} {_LONG}")
def pfv_long_form(spark, sf_dir):
    long = model.to_long(F1B.pfv(spark, sf_dir))
    return _long(model.from_long(long))


PART_FEATURES = ["l_quantity", "l_extendedprice", "l_discount", "l_tax"]


@named(
    "WITH g AS (SELECT l_partkey AS id, count(*) AS n, "
    + ", ".join(f"avg({f}) AS m{i}, stddev_samp({f}) / sqrt(count(*)::DOUBLE) AS s{i}" for i, f in enumerate(PART_FEATURES))
    + " FROM lineitem WHERE l_linenumber % 2 = 0 GROUP BY 1 HAVING count(*) >= 3) SELECT id, "
    + ", ".join(f"round(m{i}, 6) AS m{i}, round(s{i}, 6) AS s{i}" for i in range(4))
    + " FROM g WHERE " + " AND ".join(f"s{i} > 0" for i in range(4))
)
def pfv_parts_measured(spark, sf_dir):
    half = load(spark, sf_dir, "lineitem").where("l_linenumber % 2 = 0")
    df = model.from_replicates(half, "l_partkey", PART_FEATURES, least=3)
    return df.select("id", *[F.round(F.get(c, F.lit(i)), 6).alias(f"{a}{i}") for i in range(4) for c, a in (("mu", "m"), ("sigma", "s"))])


@named("""SELECT user_id, event_type, count(*) AS n, round(avg(ln(value)), 6) AS mu, round(stddev_samp(ln(value)) / sqrt(count(*)::DOUBLE), 6) AS sigma
    FROM events WHERE value > 0 AND ts < TIMESTAMP '2024-01-16' GROUP BY 1, 2 HAVING count(*) >= 2 AND stddev_samp(ln(value)) > 0""")
def pfv_users_measured(spark, sf_dir):
    ev = load(spark, sf_dir, "events").where("value > 0 and ts < timestamp_ntz '2024-01-16 00:00:00'")
    x = F.log("value")
    g = ev.groupBy("user_id", "event_type").agg(F.count("*").alias("n"), F.avg(x).alias("mu"), F.stddev_samp(x).alias("sd")).where("n >= 2 and sd > 0")
    return g.select("user_id", "event_type", "n", r6("mu"), F.round(F.col("sd") / F.sqrt(F.col("n").cast("double")), 6).alias("sigma"))


# -- densities ------------------------------------------------------------------------------------
def _density(combine: str, backend: str, r: Recipe, n: int, d: int | None) -> Query:
    def run(spark, sf_dir):
        db, q = both(r, spark, sf_dir, n)
        return identify.scores(db, q, combine, backend, d=d).select("qid", "id", r6("log_density"))

    return run


for _name, _combine, _backend, _r, _n in (
    ("match_log_density_variance", "variance", "sql", F1, N1), ("match_log_density_stddev", "stddev", "sql", F1, N1),
    ("match_log_density_arrow", "variance", "arrow", F1, N1), ("match_log_density_unrolled", "variance", "sql", F2, N1),
):
    named(f"WITH {o.workload(_r, _n)}, {o.wide_pairs(_r, _combine) if _r is F2 else o.pairs(_combine)} SELECT qid, id, round(ld, 6) AS log_density FROM pairs", _name)(_density(_combine, _backend, _r, _n, _r.d if _r is F2 else None))


@named(f"""WITH {o.workload(F1, N1)} SELECT q.qid AS qid, v.id AS id, round(sum({o.log_normal('q.mu', 'v.mu', 'v.sigma')}), 6) AS log_density
    FROM v JOIN q ON v.dim = q.dim GROUP BY 1, 2""")
def point_density(spark, sf_dir):
    db, q = both(F1, spark, sf_dir, N1)
    q = F.broadcast(q.select("qid", F.col("mu").alias("x")))
    return db.crossJoin(q).select("qid", "id", F.round(log_density_point(F.col("mu"), F.col("sigma"), F.col("x")), 6).alias("log_density"))


# -- posterior ------------------------------------------------------------------------------------
_P = "round(exp(ld - lt), 6) AS p"


@named(f"WITH {o.workload(F1B, N1)}, {o.pairs()}, {o.total()} SELECT qid, id, {_P} FROM pairs JOIN totals USING (qid)")
def posterior_all(spark, sf_dir):
    db, q = both(F1B, spark, sf_dir, N1)
    return identify.posterior(db, q).select("qid", "id", r6("p"))


@named(f"""WITH {o.workload(F1B, N1)}, {o.pairs(name='plain')}, pairs AS (SELECT qid, id, ld + ln(1e0 + id % 5) AS ld FROM plain), {o.total()}
    SELECT qid, id, {_P} FROM pairs JOIN totals USING (qid)""")
def posterior_prior(spark, sf_dir):
    db, q = both(F1B, spark, sf_dir, N1)
    return identify.posterior(db.withColumn("prior", F.lit(1.0) + F.col("id") % 5), q, prior="prior").select("qid", "id", r6("p"))


@named(f"""WITH {o.workload(F1B, N1)}, {o.pairs(name='whole')}, pairs AS (SELECT * FROM whole WHERE id % 3 = 0), {o.total()}, {o.total('whole', 'all_totals')}
    SELECT qid, id, round(exp(ld - t.lt), 6) AS p, round(exp(ld - a.lt), 6) AS p_database FROM pairs JOIN totals t USING (qid) JOIN all_totals a USING (qid)""")
def posterior_subset(spark, sf_dir):
    db, q = both(F1B, spark, sf_dir, N1)
    chosen = db.where("id % 3 = 0").select("id").crossJoin(F.broadcast(q.select("qid")))
    inside = identify.posterior(db, q, candidates=chosen).select("qid", "id", r6("p"))
    whole = identify.posterior(db, q, candidates=chosen, denominator="database").select("qid", "id", F.round("p", 6).alias("p_database"))
    return inside.join(whole, ["qid", "id"])


# -- most likely, above a threshold ---------------------------------------------------------------
def _top(r: Recipe, n: int, k: int, combine: str = "variance") -> str:
    pairs = o.pairs(combine) if r.table == "embeddings" else o.wide_pairs(r, combine)
    return f"WITH {o.workload(r, n)}, {pairs}, {o.best(k)} SELECT qid, id, round(ld, 6) AS log_density, rk AS rank FROM ranked WHERE rk <= {k}"


def _answers(df: DataFrame) -> DataFrame:
    return df.select("qid", "id", r6("log_density"), F.col("rank").cast("long").alias("rank"))


def _mliq(r: Recipe, n: int, k: int, combine: str = "variance") -> Query:
    def run(spark, sf_dir):
        db, q = both(r, spark, sf_dir, n)
        return _answers(identify.mliq_scan(db, q, k, combine))

    return run


for _name, _r, _n, _k, _combine in (("mliq_1", F1, N1, 1, "variance"), ("mliq_3", F1, N1, 3, "variance"), ("mliq_3_stddev", F1, N1, 3, "stddev"), ("mliq_1_large", F2, N2, 1, "variance")):
    named(_top(_r, _n, _k, _combine), _name)(_mliq(_r, _n, _k, _combine))


@named(f"WITH {o.workload(F1B, N1)}, {o.pairs()}, {o.total()}, {o.ranked()} SELECT qid, id, rk AS rank, {_P} FROM ranked JOIN totals USING (qid) WHERE rk <= 10")
def mliq_10_prob(spark, sf_dir):
    db, q = both(F1B, spark, sf_dir, N1)
    return identify.mliq_scan(db, q, 10, with_probability=True).select("qid", "id", F.col("rank").cast("long").alias("rank"), r6("p"))


_TWICE = o.workload(F1, N1).replace("v AS (", "v0 AS (", 1).replace("FROM v JOIN chosen", "FROM v0 JOIN chosen") + ", v AS (SELECT * FROM v0 UNION ALL SELECT id + 1000000, dim, mu, sigma FROM v0)"


# sums in SQL may differ in the last digit from row to row, so ties are told at nine digits
@named(f"WITH {_TWICE}, {o.pairs()}, {o.ranked(by='round(ld, 9) DESC')} SELECT qid, id, round(ld, 6) AS log_density, rk AS rank FROM ranked WHERE rk <= 3")
def mliq_ties(spark, sf_dir):
    db, q = both(F1, spark, sf_dir, N1)
    twice = db.select(F.explode(F.array(F.col("id"), F.col("id") + 1_000_000)).alias("id"), "mu", "sigma")
    return _answers(identify.mliq_scan(twice, q, 3))


def _above(r: Recipe, n: int, t: float) -> str:
    pairs = o.pairs() if r.table == "embeddings" else o.wide_pairs(r)
    return f"WITH {o.workload(r, n)}, {pairs}, {o.total()} SELECT qid, id, {_P} FROM pairs JOIN totals USING (qid) WHERE exp(ld - lt) >= {o.num(t)}"


def _tiq(r: Recipe, n: int, t: float) -> Query:
    def run(spark, sf_dir):
        db, q = both(r, spark, sf_dir, n)
        return identify.tiq_scan(db, q, t).select("qid", "id", r6("p"))

    return run


for _name, _r, _n, _t in (("tiq_010", F1B, N1, 0.1), ("tiq_020", F1B, N1, 0.2), ("tiq_080", F1B, N1, 0.8), ("tiq_zero", F1B, N1, 0.0), ("tiq_020_large", F2, N2, 0.2)):
    named(_above(_r, _n, _t), _name)(_tiq(_r, _n, _t))


@named(f"""WITH {o.workload(F1, N1).replace('q AS (', 'q0 AS (', 1)}, q AS (SELECT qid, dim, mu, 0e0 AS sigma FROM q0), {o.pairs()}, {o.ranked()}
    SELECT qid, id, round(ld, 6) AS log_density, rk AS rank FROM ranked WHERE rk <= 3""")
def exact_query_sigma0(spark, sf_dir):
    db, q = both(F1, spark, sf_dir, N1)
    return _answers(identify.mliq_scan(db, q.withColumn("sigma", F.transform("sigma", lambda s: F.lit(0.0))), 3))


# -- bounds over fixed pages ----------------------------------------------------------------------
def _fixed_boxes(spark, sf_dir) -> DataFrame:
    long = model.to_long(F1.pfv(spark, sf_dir))
    return long.groupBy((F.col("id") % 16).alias("page"), "dim").agg(F.min("mu").alias("ml"), F.max("mu").alias("mh"), F.min("sigma").alias("sl"), F.max("sigma").alias("sh"))


def _bound(kind: str, corners: int = 4) -> Query:
    def run(spark, sf_dir):
        q = F1.queries(spark, sf_dir, N1)
        q = model.to_long(q.withColumnRenamed("qid", "id")).select(F.col("id").alias("qid"), "dim", F.col("mu").alias("x"), F.col("sigma").alias("qs"))
        rows = _fixed_boxes(spark, sf_dir).join(F.broadcast(q), "dim")
        box = F.col("ml"), F.col("mh"), bounds.widened(F.col("sl"), F.col("qs")), bounds.widened(F.col("sh"), F.col("qs"))
        term = bounds.log_hull(*box, F.col("x")) if kind == "hull" else bounds.log_floor(*box, F.col("x"), corners)
        return rows.groupBy("qid", "page").agg(F.sum(term).alias("bound")).select("qid", "page", r6("bound"))

    return run


for _name, _kind, _corners in (("hull_by_page", "hull", 4), ("floor_by_page", "floor", 4), ("floor_two_corner", "floor", 2)):
    named(f"WITH {o.workload(F1, N1)}, {o.BOXES}, {o.bound(_kind, _corners)} SELECT qid, page, round(bound, 6) AS bound FROM b", _name)(_bound(_kind, _corners))


@named(f"""WITH {o.workload(F1, N1)}, {o.BOXES}, {o.bound('hull').replace('b AS (', 'h AS (', 1)}, {o.bound('floor').replace('b AS (', 'f AS (', 1)},
    n AS (SELECT id % 16 AS page, count(DISTINCT id) AS n FROM v GROUP BY 1)
    SELECT qid, page, round(ln(n) + f.bound, 6) AS low, round(ln(n) + h.bound, 6) AS high FROM h JOIN f USING (qid, page) JOIN n USING (page)""")
def sum_bounds_by_page(spark, sf_dir):
    h = QUERIES["hull_by_page"](spark, sf_dir).withColumnRenamed("bound", "h")
    f = QUERIES["floor_by_page"](spark, sf_dir).withColumnRenamed("bound", "f")
    n = F1.pfv(spark, sf_dir).groupBy((F.col("id") % 16).alias("page")).agg(F.log(F.count("*").cast("double")).alias("n"))
    return h.join(f, ["qid", "page"]).join(F.broadcast(n), "page").select("qid", "page", F.round(F.col("n") + F.col("f"), 5).alias("low"), F.round(F.col("n") + F.col("h"), 5).alias("high"))


ORACLES["sum_bounds_by_page"] = ORACLES["sum_bounds_by_page"].replace("round(ln(n) + f.bound, 6)", "round(ln(n) + round(f.bound, 6), 5)").replace("round(ln(n) + h.bound, 6)", "round(ln(n) + round(h.bound, 6), 5)")


@named(f"""WITH {o.database(F1)}, {o.BOXES} SELECT page, round(sum(ln(1e0 + {o.num(2 / math.sqrt(2 * math.pi * math.e))} * ln(sh / sl) + (mh - ml) / ({o.num(math.sqrt(2 * math.pi))} * sl))), 6) AS log_cost
    FROM boxes GROUP BY page""")
def access_cost_by_page(spark, sf_dir):
    term = cost.log_access_cost(F.col("ml"), F.col("mh"), F.col("sl"), F.col("sh"))
    return _fixed_boxes(spark, sf_dir).groupBy("page").agg(F.sum(term).alias("log_cost")).select("page", r6("log_cost"))


@named(f"""WITH x AS (SELECT c_custkey AS id, c_acctbal / 1e3 AS x FROM customer WHERE c_acctbal IS NOT NULL),
    g AS (SELECT id, x, 3e0 - x AS l, x - 4e0 AS r, greatest(3e0 - x, x - 4e0, 0e0) AS gap FROM x),
    s AS (SELECT *, least(greatest(gap, 0.6e0), 0.9e0) AS s FROM g)
    SELECT id, x, CASE WHEN l > 0.9e0 THEN 1 WHEN l > 0.6e0 THEN 2 WHEN l > 0 THEN 3 WHEN r <= 0 THEN 4 WHEN r <= 0.6e0 THEN 5 WHEN r <= 0.9e0 THEN 6 ELSE 7 END AS sector,
    round(exp(-{o.num(0.5 * math.log(2 * math.pi))} - ln(s) - pow(gap / s, 2) / 2e0), 6) AS hull FROM s""")
def hull_sectors(spark, sf_dir):
    """The hull of one box over the customers' balances, in thousands: they fall in all seven sections."""
    box = F.lit(3.0), F.lit(4.0), F.lit(0.6), F.lit(0.9)
    df = load(spark, sf_dir, "customer").where("c_acctbal is not null").select(F.col("c_custkey").alias("id"), (F.col("c_acctbal") / 1e3).alias("x"))
    return df.select("id", "x", bounds.hull_sector(*box, F.col("x")).alias("sector"), F.round(F.exp(bounds.log_hull(*box, F.col("x"))), 6).alias("hull"))


# -- baselines ------------------------------------------------------------------------------------
def _near(term: str, k: int, n: int = N1) -> str:
    dist = f"pairs AS (SELECT q.qid AS qid, v.id AS id, sqrt(sum({term})) AS ld FROM v JOIN q ON v.dim = q.dim GROUP BY 1, 2)"
    return f"WITH {o.workload(F1, n)}, {dist}, {o.ranked(by='ld')} SELECT qid, id, round(ld, 6) AS distance, rk AS rank FROM ranked WHERE rk <= {k}"


_EUCLID = "(v.mu - q.mu) * (v.mu - q.mu)"


def _nn(k: int, **options) -> Query:
    def run(spark, sf_dir):
        db, q = both(F1, spark, sf_dir, N1)
        return baselines.nn(db, q, k, **options).select("qid", "id", r6("distance"), F.col("rank").cast("long").alias("rank"))

    return run


named(_near(_EUCLID, 1), "nn_1")(_nn(1))
named(_near(_EUCLID, 3), "nn_3")(_nn(3))
named(_near(_EUCLID, 9), "nn_multiples")(_nn(9))
named(_near(_EUCLID + " / (q.sigma * q.sigma)", 3), "nn_weighted")(_nn(3, weights="query"))
# a diagonal ellipsoid with axes growing by feature, so that SQL can follow
named(_near(_EUCLID + " * (1e0 + v.dim)", 3), "nn_ellipsoid")(_nn(3, shape=np.diag(1.0 + np.arange(F1.d))))

_Z = o.num(baselines.z_of(0.95))
_MEET = f"cand AS (SELECT q.qid AS qid, v.id AS id FROM v JOIN q ON v.dim = q.dim GROUP BY 1, 2 HAVING bool_and(abs(v.mu - q.mu) <= {_Z} * (v.sigma + q.sigma)))"
_FILTERED = f"{o.pairs(name='whole')}, {_MEET}, pairs AS (SELECT whole.* FROM whole JOIN cand USING (qid, id))"


@named(f"WITH {o.workload(F1, N1)}, {_MEET} SELECT qid, id FROM cand")
def box_candidates(spark, sf_dir):
    return baselines.box_candidates(*both(F1, spark, sf_dir, N1)).select("qid", "id")


@named(f"WITH {o.workload(F1, N1)}, {_FILTERED}, {o.ranked()} SELECT qid, id, round(ld, 6) AS log_density, rk AS rank FROM ranked WHERE rk <= 3")
def box_mliq(spark, sf_dir):
    return _answers(baselines.box(*both(F1, spark, sf_dir, N1), k=3))


@named(f"WITH {o.workload(F1B, N1)}, {_FILTERED}, {o.total()} SELECT qid, id, {_P} FROM pairs JOIN totals USING (qid) WHERE exp(ld - lt) >= 0.2e0")
def box_tiq_020(spark, sf_dir):
    return baselines.box(*both(F1B, spark, sf_dir, N1), kind="tiq", threshold=0.2).select("qid", "id", r6("p"))


@named(f"WITH {o.workload(F1, N1)}, {_MEET} SELECT DISTINCT q.qid AS qid, q.qid AS truth_id FROM q ANTI JOIN (SELECT qid FROM cand WHERE id = qid) c ON q.qid = c.qid")
def box_dismissals(spark, sf_dir):
    db, q = both(F1, spark, sf_dir, N1)
    return baselines.dismissed(baselines.box_candidates(db, q), q)


@named(f"""WITH {o.workload(F1, N1)}, {_MEET} SELECT {N1}::BIGINT AS queries, (SELECT count(*) FROM cand) AS candidates,
    {N1}::BIGINT - (SELECT count(*) FROM cand WHERE id = qid) AS dismissed""".replace(f"{N1}::BIGINT", "(SELECT count(DISTINCT qid) FROM q)"))
def box_filter_quality(spark, sf_dir):
    db, q = both(F1, spark, sf_dir, N1)
    return measures.filter_quality(baselines.box_candidates(db, q), q.select("qid", "truth_id"))


# -- quality --------------------------------------------------------------------------------------
#: Answers so many times as large as the single one that is sought.
MULTIPLES = range(1, 10)


def _quality_sql(r: Recipe, n: int) -> str:
    return f"""WITH {o.workload(r, n)}, {o.wide_pairs(r)}, {o.wide_near(r)}, {o.best(9)}, {o.best(9, 'near0', 'rn', 'ld')},
    a AS (SELECT 'mliq' AS method, qid, id, rk FROM ranked UNION ALL SELECT 'nn', qid, id, rk FROM rn)
    SELECT method, k::BIGINT AS k, count(*) AS retrieved, sum((id = qid)::INT)::BIGINT AS hits,
    round(sum((id = qid)::INT)::DOUBLE / (SELECT count(DISTINCT qid) FROM q), 6) AS recall, round(sum((id = qid)::INT)::DOUBLE / count(*), 6) AS precision
    FROM a JOIN (VALUES {', '.join(f'({m})' for m in MULTIPLES)}) t(k) ON rk <= k GROUP BY 1, 2"""


def _quality(r: Recipe, n: int) -> Query:
    """Precision and recall of most likely objects and of nearest means, for answers 1 to 9 times as large."""

    def run(spark, sf_dir):
        db, q = both(r, spark, sf_dir, n)
        mark = lambda rows, method: rows.select(F.lit(method).alias("method"), "qid", "id", "rank")
        found = mark(identify.mliq_scan(db, q, 9), "mliq").unionByName(mark(baselines.nn(db, q, 9), "nn"))
        # one pass over the answers for all multiples
        each = found.select("*", F.explode(F.sequence(F.col("rank"), F.lit(9))).alias("k"))
        rows = each.groupBy("method", "k").agg(F.count("*").alias("retrieved"), F.sum((F.col("id") == F.col("qid")).cast("long")).alias("hits"))
        asked = float(q.count())
        return rows.select("method", F.col("k").cast("long").alias("k"), "retrieved", "hits", F.round(F.col("hits") / asked, 6).alias("recall"), F.round(F.col("hits") / F.col("retrieved"), 6).alias("precision"))

    return run


named(_quality_sql(F1, N1), "precision_recall_mliq_vs_nn")(_quality(F1, N1))
named(_quality_sql(F2, N2), "precision_recall_large")(_quality(F2, N2))
named(_quality_sql(F2C, N2), "precision_recall_clustered")(_quality(F2C, N2))


# -- the tree: its answers must be the scan's -----------------------------------------------------
def _tree(r: Recipe, spark, sf_dir, capacity: int = 16, **options) -> build.Tree:
    return build.build(r.pfv(spark, sf_dir), capacity, **options)


@named(_top(F1, N1, 1))
def tree_mliq_1(spark, sf_dir):
    return _answers(search.mliq(_tree(F1, spark, sf_dir), F1.queries(spark, sf_dir, N1), 1))


@named(_top(F2, N2, 1))
def tree_mliq_large(spark, sf_dir):
    tree = _tree(F2, spark, sf_dir, 64, group_rows=4_000)
    return _answers(search.mliq(tree, F2.queries(spark, sf_dir, N2), 1))


@named(f"WITH {o.workload(F1B, N1)}, {o.pairs()}, {o.total()}, {o.ranked()} SELECT qid, id, rk AS rank, {_P} FROM ranked JOIN totals USING (qid) WHERE rk <= 3")
def tree_mliq_3_prob(spark, sf_dir):
    df = search.mliq(_tree(F1B, spark, sf_dir), F1B.queries(spark, sf_dir, N1), 3, digits=9)
    return df.select("qid", "id", F.col("rank").cast("long").alias("rank"), r6("p"))


def _tree_tiq(t: float) -> Query:
    def run(spark, sf_dir):
        return search.tiq(_tree(F1B, spark, sf_dir), F1B.queries(spark, sf_dir, N1), t, digits=9).select("qid", "id", r6("p"))

    return run


named(_above(F1B, N1, 0.2), "tree_tiq_020")(_tree_tiq(0.2))
named(_above(F1B, N1, 0.8), "tree_tiq_080")(_tree_tiq(0.8))


@named(_top(F1, N1, 3))
def tree_insert_mliq(spark, sf_dir):
    db, q = both(F1, spark, sf_dir, N1)
    tree = build.insert(build.build(db.where("id % 4 <> 0"), 16), db.where("id % 4 = 0"))
    return _answers(search.mliq(tree, q, 3))


@named("SELECT 0::BIGINT AS page_id, '' AS what WHERE false")
def tree_invariants(spark, sf_dir):
    return build.violations(_tree(F1, spark, sf_dir), F1.d)


@named(_top(F1, N1, 3))
def static_cut_mliq(spark, sf_dir):
    return _answers(search.static_cut_mliq(_tree(F1, spark, sf_dir), F1.queries(spark, sf_dir, N1), 3))


@named(_top(F1, N1, 3))
def forest_mliq(spark, sf_dir):
    return _answers(search.forest_mliq(F1.pfv(spark, sf_dir), F1.queries(spark, sf_dir, N1), 3))


@named(_top(F1, N1, 3))
def tree_mliq_auto(spark, sf_dir):
    return _answers(search.mliq(_tree(F1, spark, sf_dir), F1.queries(spark, sf_dir, N1), 3, plan="auto"))


@named(_top(F2, N2, 3))
def quantised_mliq(spark, sf_dir):
    db, q = both(F2, spark, sf_dir, N2)
    return _answers(quant.quantised_mliq(db, q, 3, F2.d))


@named(_top(F2C, N2, 1))
def tree_mliq_clustered(spark, sf_dir):
    return _answers(search.mliq(_tree(F2C, spark, sf_dir, 64, group_rows=4_000), F2C.queries(spark, sf_dir, N2), 1))


@named(_above(F2C, N2, 0.2))
def tree_tiq_clustered(spark, sf_dir):
    tree = _tree(F2C, spark, sf_dir, 64, group_rows=4_000)
    return search.tiq(tree, F2C.queries(spark, sf_dir, N2), 0.2, digits=9).select("qid", "id", r6("p"))


@named(_above(F2, N2, 0.2))
def tree_tiq_large(spark, sf_dir):
    tree = _tree(F2, spark, sf_dir, 64, group_rows=4_000)
    return search.tiq(tree, F2.queries(spark, sf_dir, N2), 0.2, digits=9).select("qid", "id", r6("p"))


# pages only: every object whose probability is sure is right, and no object above the threshold is lost
@named(f"WITH {o.workload(F1B, N1)}, {o.pairs()}, {o.total()} SELECT count(*) AS above, 0::BIGINT AS lost, 0::BIGINT AS wrong FROM pairs JOIN totals USING (qid) WHERE exp(ld - lt) >= 0.2e0")
def tree_tiq_pages_only(spark, sf_dir):
    db, q = both(F1B, spark, sf_dir, N1)
    found = search.tiq(_tree(F1B, spark, sf_dir), q, 0.2, certify=False).select("qid", "id", "decided")
    true = identify.tiq_scan(db, q, 0.2).select("qid", "id", F.lit(True).alias("above"))
    rows = true.join(found, ["qid", "id"], "full")
    total = lambda c: F.coalesce(F.sum(c.cast("long")), F.lit(0))
    return rows.agg(F.count("above").alias("above"), total(F.col("decided").isNull()).alias("lost"), total(F.col("decided") & F.col("above").isNull()).alias("wrong"))


# the bounds that the search reports hold the exact probability, and are as narrow as asked
@named(f"WITH {o.workload(F1B, N1)}, {o.pairs()}, {o.total()}, {o.ranked()} SELECT qid, id, {_P}, true AS inside, true AS narrow FROM ranked JOIN totals USING (qid) WHERE rk <= 3")
def tree_interval_widths(spark, sf_dir):
    db, q = both(F1B, spark, sf_dir, N1)
    found = search.mliq(_tree(F1B, spark, sf_dir), q, 3, digits=4).select("qid", "id", "p_low", "p_high")
    exact = identify.mliq_scan(db, q, 3, with_probability=True).select("qid", "id", "p")
    inside = (F.col("p") >= F.col("p_low") - 1e-9) & (F.col("p") <= F.col("p_high") + 1e-9)
    return exact.join(found, ["qid", "id"]).select("qid", "id", r6("p"), inside.alias("inside"), (F.col("p_high") - F.col("p_low") < 0.5e-4).alias("narrow"))


def _box_index(r: Recipe, n: int, find, *cols) -> Query:
    def run(spark, sf_dir):
        db, q = both(r, spark, sf_dir, n)
        return find(boxindex.build(db, 16), q).select("qid", "id", *[c() if callable(c) else c for c in cols])

    return run


_RANK = lambda: F.col("rank").cast("long").alias("rank")
named(ORACLES["box_mliq"], "box_index_mliq")(_box_index(F1, N1, lambda index, q: boxindex.mliq(index, q, 3), lambda: r6("log_density"), _RANK))
named(ORACLES["box_tiq_020"], "box_index_tiq_020")(_box_index(F1B, N1, lambda index, q: boxindex.tiq(index, q, 0.2), lambda: r6("p")))
named(ORACLES["box_tiq_020"].replace("0.2e0", "0.8e0"), "box_index_tiq_080")(_box_index(F1B, N1, lambda index, q: boxindex.tiq(index, q, 0.8), lambda: r6("p")))


# -- measured uncertainty: half of the measurements are asked against the other half ------------------
_HALVES = "WITH " + ", ".join(
    f"{t} AS (SELECT l_partkey AS id, [" + ", ".join(f"avg({f})" for f in PART_FEATURES) + "] AS mu, [" + ", ".join(f"stddev_samp({f}) / sqrt(count(*)::DOUBLE)" for f in PART_FEATURES)
    + f"] AS sigma FROM lineitem WHERE l_linenumber % 2 = {half} GROUP BY 1 HAVING count(*) >= 3 AND " + " AND ".join(f"stddev_samp({f}) > 0" for f in PART_FEATURES) + ")"
    for t, half in (("vv", 0), ("qq", 1))
) + ", pairs AS (SELECT qq.id AS qid, vv.id AS id, " + " + ".join(o.log_normal(f"qq.mu[{i}]", f"vv.mu[{i}]", o.combined(f"vv.sigma[{i}]", f"qq.sigma[{i}]", "variance")) for i in range(1, 5)) + " AS ld FROM vv, qq WHERE qq.id % 100 = 0)"


@named(f"{_HALVES}, {o.total()}, {o.ranked()} SELECT qid, id, rk AS rank, {_P} FROM ranked JOIN totals USING (qid) WHERE rk <= 3")
def identify_parts_measured(spark, sf_dir):
    lines = load(spark, sf_dir, "lineitem")
    half = lambda n: model.from_replicates(lines.where(f"l_linenumber % 2 = {n}"), "l_partkey", PART_FEATURES, least=3)
    queries = half(1).where("id % 100 = 0").withColumnRenamed("id", "qid")
    return identify.mliq_scan(half(0), queries, 3, with_probability=True).select("qid", "id", _RANK(), r6("p"))


# -- further relational forms ----------------------------------------------------------------------------
@named(f"WITH {o.workload(F1, N1)}, {_MEET} SELECT qid, id FROM cand")
def box_join_bucketed(spark, sf_dir):
    return baselines.box_join(*both(F1, spark, sf_dir, N1)).select("qid", "id")


@named(_top(F1, N1, 1).replace(", rk AS rank", ""))
def mliq_single_aggregate(spark, sf_dir):
    return identify.most_likely(*both(F1, spark, sf_dir, N1)).select("qid", "id", r6("log_density"))


@named(_top(F1, N1, 3))
def mliq_lateral(spark, sf_dir):
    return _answers(identify.mliq_lateral(*both(F1, spark, sf_dir, N1), 3))


@named("""SELECT strftime(w, '%Y-%m-%d %H') AS start, user_id, event_type, count(*) AS n, round(avg(ln(value)), 6) AS mu, round(stddev_samp(ln(value)) / sqrt(count(*)::DOUBLE), 6) AS sigma
    FROM (SELECT *, time_bucket(INTERVAL '12 hours', ts::TIMESTAMP, TIMESTAMP '1970-01-01') - to_hours(12 * s) AS w FROM events, range(2) r(s) WHERE value > 0)
    GROUP BY w, 2, 3 HAVING count(*) >= 2 AND stddev_samp(ln(value)) > 0""")
def stream_sliding_pfv(spark, sf_dir):
    rows = stream.windowed_pfv(load(spark, sf_dir, "events"), "1 day", "12 hours")
    return rows.select(F.date_format("start", "yyyy-MM-dd HH").alias("start"), "user_id", "event_type", "n", r6("mu"), r6("sigma"))


@named("""WITH e AS (SELECT *, CASE WHEN ts - lag(ts) OVER w < INTERVAL '1 hour' THEN 0 ELSE 1 END AS new FROM events WHERE value > 0 WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
    s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS part FROM e)
    SELECT strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, user_id, count(*) AS n, round(avg(ln(value)), 6) AS mu, round(stddev_samp(ln(value)) / sqrt(count(*)::DOUBLE), 6) AS sigma
    FROM s GROUP BY user_id, part HAVING count(*) >= 2 AND stddev_samp(ln(value)) > 0""")
def stream_session_pfv(spark, sf_dir):
    rows = stream.session_pfv(load(spark, sf_dir, "events"))
    return rows.select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "user_id", "n", r6("mu"), r6("sigma"))


@named("""SELECT user_id, count(*) AS n, round(avg(ln(v)), 6) AS mu FROM (SELECT user_id, (json_extract_string(props, '$.k'))::DOUBLE + 1 AS v FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL) GROUP BY 1""")
def json_feature(spark, sf_dir):
    k = F.get_json_object("props", "$.k").cast("double")
    return load(spark, sf_dir, "events").where(k.isNotNull()).groupBy("user_id").agg(F.count("*").alias("n"), F.round(F.avg(F.log(k + 1)), 6).alias("mu"))


@named("""SELECT event_type, count(DISTINCT user_id) > 0 AS some, true AS users_near, true AS median_near FROM events GROUP BY 1""")
def sketch_summaries(spark, sf_dir):
    """Users by a distinct-count sketch and the middle value by a quantile sketch, beside the exact figures."""
    rows = load(spark, sf_dir, "events").where("value is not null").groupBy("event_type").agg(
        F.hll_sketch_estimate(F.hll_sketch_agg("user_id", 14)).alias("a"), F.countDistinct("user_id").alias("b"),
        F.percentile_approx("value", 0.5, 10_000).alias("c"), F.percentile("value", F.lit(0.5)).alias("d"),
    )
    return rows.select("event_type", (F.col("b") > 0).alias("some"), (F.abs(F.col("a") - F.col("b")) <= 0.05 * F.col("b")).alias("users_near"), (F.abs(F.col("c") - F.col("d")) <= 0.02 * F.abs("d")).alias("median_near"))


# -- streams ----------------------------------------------------------------------------------------
@named(_top(F1, N1, 3))
def stream_identify_batchwise(spark, sf_dir):
    db, q = both(F1, spark, sf_dir, N1)
    base = f"{work_dir(spark)}/stream-{uuid.uuid4().hex}"
    q.select("qid", "mu", "sigma").repartition(3).write.parquet(f"{base}/in")
    arriving = stream.available(spark, f"{base}/in", "qid long, mu array<double>, sigma array<double>")
    sink = lambda df, n: df.write.mode("overwrite").parquet(f"{base}/out/batch={n}")
    stream.identify(arriving, db, sink, k=3, checkpointLocation=f"{base}/state").awaitTermination()
    return _answers(spark.read.parquet(f"{base}/out"))


@named("""SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, user_id, event_type, count(*) AS n, round(avg(ln(value)), 6) AS mu,
    round(stddev_samp(ln(value)) / sqrt(count(*)::DOUBLE), 6) AS sigma FROM events WHERE value > 0 GROUP BY 1, 2, 3 HAVING count(*) >= 2 AND stddev_samp(ln(value)) > 0""")
def stream_window_pfv(spark, sf_dir):
    rows = stream.windowed_pfv(load(spark, sf_dir, "events"))
    return rows.select(F.date_format("start", "yyyy-MM-dd").alias("day"), "user_id", "event_type", "n", r6("mu"), r6("sigma"))


# -- versions of a vector over time ---------------------------------------------------------------
_VERSIONS = """v AS (SELECT user_id, date_trunc('day', ts) AS since, avg(ln(value)) AS mu, stddev_samp(ln(value)) / sqrt(count(*)::DOUBLE) AS sigma
    FROM events WHERE value > 0 GROUP BY 1, 2 HAVING count(*) >= 2 AND stddev_samp(ln(value)) > 0),
    p AS (SELECT event_id, user_id, ts FROM events WHERE event_type = 'purchase')"""


def _versions(spark, sf_dir) -> tuple[DataFrame, DataFrame]:
    """Purchases to place in time, and one vector for each user and day with two events or more."""
    events, x = load(spark, sf_dir, "events"), F.log("value")
    rows = events.where("value > 0").groupBy("user_id", F.date_trunc("day", "ts").alias("since"))
    rows = rows.agg(F.count("*").alias("n"), F.avg(x).alias("mu"), F.stddev_samp(x).alias("sd")).where("n >= 2 and sd > 0")
    return events.where("event_type = 'purchase'").select("event_id", "user_id", F.col("ts").cast("timestamp").alias("ts")), rows.select("user_id", F.col("since").cast("timestamp").alias("since"), "mu", (F.col("sd") / F.sqrt(F.col("n").cast("double"))).alias("sigma"))


@named(f"WITH {_VERSIONS} SELECT event_id, p.user_id AS user_id, round(mu, 6) AS mu, round(sigma, 6) AS sigma FROM p ASOF LEFT JOIN v ON p.user_id = v.user_id AND p.ts >= v.since")
def pfv_asof(spark, sf_dir):
    found = versions.as_of(*_versions(spark, sf_dir), "user_id", "ts", "since", ["mu", "sigma"])
    return found.select("event_id", "user_id", r6("mu"), r6("sigma"))


@named(f"""WITH {_VERSIONS}, w AS (SELECT *, lead(since) OVER (PARTITION BY user_id ORDER BY since) AS till FROM v)
    SELECT event_id, p.user_id AS user_id, round(mu, 6) AS mu, round(sigma, 6) AS sigma FROM p JOIN w ON p.user_id = w.user_id AND p.ts >= w.since AND (w.till IS NULL OR p.ts < w.till)""")
def pfv_interval_join(spark, sf_dir):
    queries, rows = _versions(spark, sf_dir)
    found = versions.during(queries, versions.valid_until(rows, "user_id", "since"), "user_id", "ts", "since")
    return found.select("event_id", "user_id", r6("mu"), r6("sigma"))


# -- joins after identification -----------------------------------------------------------------------
_WHO = f"WITH {o.workload(F2, N2)}, {o.wide_pairs(F2)}, {o.best(3)}, best AS (SELECT qid, id FROM ranked WHERE rk <= 3)"
_NATIONS = "best JOIN orders ON o_orderkey = id JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey"


def _with_nations(spark, sf_dir) -> DataFrame:
    best = identify.mliq_scan(*both(F2, spark, sf_dir, N2), 3).select("qid", "id")
    t = lambda n: load(spark, sf_dir, n)
    return (
        best.join(t("orders").select(F.col("o_orderkey").alias("id"), "o_custkey"), "id")
        .join(t("customer").select(F.col("c_custkey").alias("o_custkey"), "c_name", "c_nationkey"), "o_custkey")
        .join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    )


@named(f"{_WHO} SELECT qid, id, c_name, n_name FROM {_NATIONS}")
def identify_join_attributes(spark, sf_dir):
    return _with_nations(spark, sf_dir).select("qid", "id", "c_name", "n_name")


@named(f"{_WHO} SELECT r_name, n_name, count(*) AS n FROM {_NATIONS} GROUP BY ROLLUP (r_name, n_name)")
def identify_by_group_rollup(spark, sf_dir):
    return _with_nations(spark, sf_dir).rollup("r_name", "n_name").agg(F.count("*").alias("n"))


@named(f"""WITH {o.workload(PLANE, 1)}, {o.pairs()}, {o.total()}, dist AS (SELECT v.id AS id, sqrt(sum({_EUCLID})) AS distance FROM v JOIN q ON v.dim = q.dim GROUP BY 1)
    SELECT id, round(exp(ld - lt), 6) AS p, round(distance, 6) AS distance FROM pairs JOIN totals USING (qid) JOIN dist USING (id)""")
def fig1_example(spark, sf_dir):
    """Every customer's probability beside the distance of its means, for one query: the nearest needn't be the likeliest."""
    db, q = both(PLANE, spark, sf_dir, 1)
    p = identify.posterior(db, q).select("id", r6("p"))
    return p.join(baselines.distances(db, q).select("id", r6("distance")), "id")


@named(f"""WITH {o.workload(F1, N1)}, {o.pairs(name='whole')}, pairs AS (SELECT w.* FROM whole w JOIN embeddings e ON e.vec_id = w.id WHERE e.label = 3), {o.total()}, {o.ranked()}
    SELECT qid, id, rk AS rank, {_P} FROM ranked JOIN totals USING (qid) WHERE rk <= 3""")
def identify_filtered_scope(spark, sf_dir):
    db, q = both(F1, spark, sf_dir, N1)
    chosen = load(spark, sf_dir, "embeddings").where("label = 3").select(F.col("vec_id").alias("id"))
    return identify.on_subset(db, chosen, q, 3).select("qid", "id", F.col("rank").cast("long").alias("rank"), r6("p"))


# -- costs (no SQL counterpart) ---------------------------------------------------------------------
KINDS = (("mliq", {"k": 1}), ("tiq_020", {"threshold": 0.2}), ("tiq_080", {"threshold": 0.8}))


def _page_accesses(r: Recipe, n: int) -> Query:
    """Pages that scan, tree and box index read for each kind of query, and their share of the scan."""

    def run(spark, sf_dir):
        db, q = kept(r.pfv(spark, sf_dir)), kept(r.queries(spark, sf_dir, n))
        tree, boxes = build.build(db, 16), boxindex.build(db, 16)
        asked, rows = q.count(), []
        met = boxindex.page_reads(boxes, q).agg(F.sum("leaf_read")).first()[0]  # the same for every kind
        for kind, options in KINDS:
            read = search.page_reads(tree, q, **options).agg(F.sum("leaf_read")).first()[0]
            rows += [(kind, "scan", float(tree.leaves * asked)), (kind, "tree", float(read or 0)), (kind, "boxes", float(met or 0))]
        return measures.relative(spark.createDataFrame(rows, "kind string, method string, cost double"))

    return run


for _name, _r, _n in (("page_accesses_small", F1, N1), ("page_accesses_large", F2, N2), ("page_accesses_clustered", F2C, N2)):
    named(name=_name)(_page_accesses(_r, _n))


@named()
def split_rule_ablation(spark, sf_dir):
    """Pages read per query by split rule, trees over all rows of the clustered data."""
    db, q = kept(F2C.pfv(spark, sf_dir)), kept(F2C.queries(spark, sf_dir, N2))
    asked, rows = q.count(), []
    for rule in ("access_cost", "thumb", "mu_only", "sigma_only", "widest", "random"):
        tree = build.build(db, 16, rule)
        n = tree.leaf_pages.count()
        read = float(search.page_reads(tree, q, k=1).agg(F.sum("leaf_read")).first()[0] or 0) / asked
        rows.append((rule, n, read, read / n))
    return spark.createDataFrame(rows, "rule string, leaves long, leaf_read double, share double")
