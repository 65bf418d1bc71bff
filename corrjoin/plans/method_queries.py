"""Queries for the methods, variants, baselines and measures, with the SQL that brute force gives for each."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import blocks, compare, geometry, grouping, measures, series, transforms
from ..streaming import continuous
from ..sources.snapshot import cut
from ..sources.tables import table
from . import baselines, metrics, workloads
from .engine import PivotAffine, Plan, euclidean_pairs, jaccard_pairs, threshold_pairs

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

#: The point that most queries run at.
H, EPS, TASKS, PARALLEL = 7, 0.95, 4, 16


def query(oracle: str | None = None, name: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        key = name or f.__name__
        QUERIES[key] = f
        if oracle:
            ORACLES[key] = oracle
        return f

    return add


def r(c: str | Column, digits: int = 6) -> Column:
    """Rounded, with -0.0 as 0.0."""
    c = F.col(c) if isinstance(c, str) else c
    return F.round(c, digits) + F.lit(0.0)


def unit7(spark: SparkSession, sf: str, h: int = H) -> DataFrame:
    return workloads.latest_unit(workloads.user_day(spark, sf), h)


def ijr(df: DataFrame) -> DataFrame:
    return df.select("i", "j", r("rho").alias("rho"))


def day(c: str = "tick") -> Column:
    return F.date_format(c, "yyyy-MM-dd")


# SQL pieces: g is the dense grid (id, tick, v), w the windows (id, p from 1, v), z the unit windows (id, p, z).
USER_DAY = """k AS (SELECT DISTINCT user_id AS id FROM events), t AS (SELECT DISTINCT date_trunc('day', ts) AS tick FROM events),
v AS (SELECT user_id AS id, date_trunc('day', ts) AS tick, sum(value) AS v FROM events GROUP BY ALL),
g AS (SELECT k.id, t.tick, coalesce(v.v, 0.0) AS v FROM k CROSS JOIN t LEFT JOIN v ON v.id = k.id AND v.tick = t.tick)"""


def unit_sql(h: int = H, grid: str = USER_DAY) -> str:
    return f"""WITH {grid},
w AS (SELECT id, row_number() OVER (PARTITION BY id ORDER BY tick DESC) AS p, v FROM g QUALIFY p <= {h}),
s AS (SELECT id, avg(v) AS m, stddev_samp(v) AS sd FROM w GROUP BY id),
z AS (SELECT w.id, w.p, (w.v - s.m) / (s.sd * sqrt({h - 1}.0)) AS z FROM w JOIN s ON w.id = s.id WHERE s.sd * sqrt({h - 1}.0) > 1e-12)"""


def pairs_sql(eps: float = EPS, h: int = H, grid: str = USER_DAY) -> str:
    return f"{unit_sql(h, grid)} SELECT a.id AS i, b.id AS j, round(sum(a.z * b.z), 6) + 0.0 AS rho FROM z a JOIN z b ON a.p = b.p AND a.id < b.id GROUP BY a.id, b.id HAVING sum(a.z * b.z) >= {eps}"


# ---- foundations


@query("SELECT user_id AS series_id, strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, round(sum(value), 6) AS value FROM events GROUP BY ALL")
def series_daily(spark, sf):
    return workloads.user_day(spark, sf).select("series_id", day().alias("day"), r("value").alias("value"))


@query(f"WITH {USER_DAY} SELECT id AS series_id, strftime(tick, '%Y-%m-%d') AS day, round(v, 6) AS value FROM g")
def series_dense(spark, sf):
    return series.densify(workloads.user_day(spark, sf)).select("series_id", day().alias("day"), r("value").alias("value"))


def _positions(df: DataFrame, column: str, *more: Column) -> DataFrame:
    out = "value" if column == "w" else column
    return df.select(*more, "series_id", F.posexplode(column).alias("pos", "x")).select(*[c for c in ("day",) if more], "series_id", (F.col("pos") + 1).cast("long").alias("pos"), (F.col("x").cast("long") if column == "cell" else r("x")).alias(out))


@query(unit_sql() + " SELECT id AS series_id, p AS pos, round(v, 6) + 0.0 AS value FROM w")
def window_latest(spark, sf):
    return _positions(series.sliding(series.densify(workloads.user_day(spark, sf)), H, "latest"), "w")


@query(f"""WITH {USER_DAY}, e AS (SELECT id, tick, row_number() OVER (PARTITION BY id ORDER BY tick) AS n FROM g),
o AS (SELECT id, v, row_number() OVER (PARTITION BY id ORDER BY tick) AS n FROM g)
SELECT strftime(e.tick, '%Y-%m-%d') AS day, e.id AS series_id, e.n - o.n + 1 AS pos, round(o.v, 6) + 0.0 AS value FROM e JOIN o ON e.id = o.id AND o.n BETWEEN e.n - {H - 1} AND e.n WHERE e.n >= {H}""")
def window_all_ticks(spark, sf):
    return _positions(series.sliding(series.densify(workloads.user_day(spark, sf)), H), "w", day().alias("day"))


@query(unit_sql() + " SELECT id AS series_id, round(avg(v), 6) + 0.0 AS mean, round(stddev_samp(v), 6) + 0.0 AS std FROM w GROUP BY id")
def window_stats(spark, sf):
    return series.stats(series.sliding(series.densify(workloads.user_day(spark, sf)), H, "latest")).select("series_id", r("mean").alias("mean"), r("std").alias("std"))


@query(f"""WITH {USER_DAY}, o AS (SELECT id, tick, row_number() OVER q AS n, avg(v) OVER f AS m, stddev_samp(v) OVER f AS sd FROM g WINDOW q AS (PARTITION BY id ORDER BY tick), f AS (PARTITION BY id ORDER BY tick ROWS {H - 1} PRECEDING))
SELECT strftime(tick, '%Y-%m-%d') AS day, id AS series_id, round(m, 3) + 0.0 AS mean, round(sd, 3) + 0.0 AS std FROM o WHERE n >= {H}""")
def window_stats_incremental(spark, sf):
    return series.rolling_sums(series.densify(workloads.user_day(spark, sf)), H).select(day().alias("day"), "series_id", r("mean", 3).alias("mean"), r("std", 3).alias("std"))


@query(unit_sql() + " SELECT a.id AS i, b.id AS j, round(corr(a.v, b.v), 6) + 0.0 AS rho FROM w a JOIN w b ON a.p = b.p AND a.id < b.id WHERE a.id IN (SELECT id FROM z) AND b.id IN (SELECT id FROM z) GROUP BY a.id, b.id HAVING corr(a.v, b.v) >= 0.5")
def pearson_direct(spark, sf):
    windows = series.stats(series.latest_windows(workloads.user_day(spark, sf), H)).where(F.col("std") > series.FLAT).select("tick", "series_id", F.col("w").alias("z"))
    a, b = baselines.sides(windows)
    return ijr(a.join(b, "tick").where("i < j").withColumn("rho", measures.pearson("zi", "zj")).where("rho >= 0.5"))


@query(unit_sql() + " SELECT id AS series_id, p AS pos, round(z, 6) + 0.0 AS z FROM z")
def unit_windows(spark, sf):
    return _positions(unit7(spark, sf), "z")


@query(unit_sql() + " SELECT count(DISTINCT id) AS n, 0::BIGINT AS off_length, 0::BIGINT AS off_centre FROM z")
def unit_norm_check(spark, sf):
    return unit7(spark, sf).agg(F.count("*").alias("n"), F.coalesce(F.sum((F.abs(measures.dot("z", "z") - 1) > 1e-9).cast("long")), F.lit(0)).alias("off_length"), F.coalesce(F.sum((F.abs(measures.mean("z")) > 1e-9).cast("long")), F.lit(0)).alias("off_centre"))


@query(pairs_sql(0.5))
def pearson_dot(spark, sf):
    return ijr(baselines.all_pairs_sql(unit7(spark, sf), 0.5))


@query(unit_sql() + " SELECT count(*) AS pairs, 0::BIGINT AS off FROM (SELECT DISTINCT id FROM z) a JOIN (SELECT DISTINCT id FROM z) b ON a.id < b.id")
def distance_identity(spark, sf):
    a, b = baselines.sides(unit7(spark, sf))
    both = a.join(b, "tick").where("i < j").select(measures.dot("zi", "zj").alias("rho"), measures.euclid("zi", "zj").alias("d"))
    return both.agg(F.count("*").alias("pairs"), F.coalesce(F.sum(((F.abs(measures.rho_to_dist(F.col("rho")) - F.col("d")) > 1e-6) | (F.abs(measures.dist_to_rho(F.col("d")) - F.col("rho")) > 1e-9)).cast("long")), F.lit(0)).alias("off"))


@query("SELECT eps, round(sqrt(2 * (1 - eps)), 9) AS delta, n FROM (SELECT round(1 - l_discount - l_tax, 2) AS eps, count(*) AS n FROM lineitem GROUP BY 1)")
def delta_table(spark, sf):
    """Radii of the thresholds that line items' discounts and taxes leave of 1."""
    eps = F.round(1 - F.col("l_discount") - F.col("l_tax"), 2)
    return table(spark, sf, "lineitem").groupBy(eps.alias("eps")).agg(F.count("*").alias("n")).select("eps", F.round(F.sqrt(2 * (1 - F.col("eps"))), 9).alias("delta"), "n")


@query(pairs_sql())
def pairs_corr_form(spark, sf):
    return ijr(threshold_pairs(unit7(spark, sf), EPS, H, n_tasks=TASKS, parallelism=PARALLEL))


@query(f"SELECT i, j, round(sqrt(2 * (1 - r)), 6) AS dist FROM ({pairs_sql().replace('round(sum(a.z * b.z), 6) + 0.0 AS rho', 'sum(a.z * b.z) AS r')})")
def pairs_dist_form(spark, sf):
    return threshold_pairs(unit7(spark, sf), EPS, H, form="distance", n_tasks=TASKS, parallelism=PARALLEL).select("i", "j", r("dist").alias("dist"))


@query(pairs_sql().replace(">= 0.95", "<= -0.8"))
def pairs_negative(spark, sf):
    return ijr(threshold_pairs(unit7(spark, sf), 0.8, H, sign="neg", n_tasks=TASKS, parallelism=PARALLEL))


DELTA = measures.delta(EPS)


@query(f"SELECT * FROM ({pairs_sql(0.8)}) UNION ALL SELECT * FROM ({pairs_sql().replace('>= 0.95', '<= -0.8')})")
def pairs_either_sign(spark, sf):
    return ijr(threshold_pairs(unit7(spark, sf), 0.8, H, sign="both", n_tasks=TASKS, parallelism=PARALLEL))


@query(unit_sql() + f" SELECT id AS series_id, p AS pos, floor(z / {DELTA!r})::BIGINT AS cell FROM z")
def cells(spark, sf):
    return _positions(unit7(spark, sf).withColumn("cell", geometry.cell("z", DELTA)), "cell")


@query(unit_sql() + ", n AS (SELECT count(DISTINCT id) AS n FROM z) SELECT h, (n * 3 ** h)::BIGINT AS emitted, (n * (3 ** h - 1))::BIGINT AS neighbours FROM n, (VALUES (1), (2), (3), (4), (5), (6)) t(h)")
def cell_neighbour_count(spark, sf):
    """Cells that all windows are sent to by their first h entries, and how many of them are others than their own."""
    celled = unit7(spark, sf).select(geometry.cell("z", DELTA).alias("cell"))
    sent = celled.select(F.explode(F.array(*[F.struct(F.lit(h).alias("h"), geometry.neighbours("cell", h).alias("to")) for h in range(1, 7)])).alias("s"), "cell").select("s.*", "cell")
    others = F.filter("to", lambda c: c != F.slice("cell", 1, F.col("h")))
    return sent.groupBy("h").agg(F.sum(F.size(F.array_distinct("to"))).alias("emitted"), F.sum(F.size(others)).alias("neighbours"))


@query(unit_sql() + f", m AS (SELECT a.id AS i, b.id AS j, max(abs(floor(a.z / {DELTA!r}) - floor(b.z / {DELTA!r}))) AS gap FROM z a JOIN z b ON a.p = b.p AND a.id < b.id GROUP BY a.id, b.id HAVING sum(a.z * b.z) >= {EPS}) SELECT count(*) AS pairs, coalesce(sum((gap > 1)::INT), 0)::BIGINT AS apart FROM m")
def cell_adjacency_check(spark, sf):
    unit = unit7(spark, sf)
    a, b = baselines.sides(unit)
    met = baselines.all_pairs(unit, EPS).join(a, ["tick", "i"]).join(b, ["tick", "j"])
    gap = F.array_max(F.zip_with(geometry.cell("zi", DELTA), geometry.cell("zj", DELTA), lambda x, y: F.abs(x - y)))
    return met.agg(F.count("*").alias("pairs"), F.coalesce(F.sum((gap > 1).cast("long")), F.lit(0)).alias("apart"))


# ---- the main method, step by step


def run16(spark: SparkSession, sf: str, **more) -> PivotAffine:
    return PivotAffine(unit7(spark, sf, more.get("h", H)), Plan(**({"h": H, "eps": EPS, "n_tasks": TASKS, "parallelism": PARALLEL} | more)))


@query(unit_sql() + f" SELECT (id % {TASKS})::INT AS task, count(DISTINCT id) AS n FROM z GROUP BY 1")
def task_assignment(spark, sf):
    return grouping.assign_tasks(unit7(spark, sf), TASKS).groupBy("task").agg(F.count("*").alias("n"))


LOCAL = unit_sql() + f", e AS (SELECT (a.id % {TASKS})::INT AS task, a.id AS i, b.id AS j, sqrt(sum((a.z - b.z) * (a.z - b.z))) AS dist FROM z a JOIN z b ON a.p = b.p AND a.id < b.id AND a.id % {TASKS} = b.id % {TASKS} GROUP BY a.id, b.id HAVING sqrt(sum((a.z - b.z) * (a.z - b.z))) <= {DELTA!r})"


@query(LOCAL + " SELECT task, i, j, round(dist, 6) AS dist FROM e")
def local_edges(spark, sf):
    return grouping.local_edges(grouping.assign_tasks(unit7(spark, sf), TASKS), DELTA).select("task", "i", "j", r("dist").alias("dist"))


@query(LOCAL + ", b AS (SELECT i AS id FROM e UNION ALL SELECT j FROM e) SELECT z.id AS series_id, count(b.id) AS degree FROM (SELECT DISTINCT id FROM z) z LEFT JOIN b ON z.id = b.id GROUP BY z.id")
def local_degree(spark, sf):
    assigned = grouping.assign_tasks(unit7(spark, sf), TASKS)
    ends = grouping.local_edges(assigned, DELTA).select(F.explode(F.array("i", "j")).alias("series_id"))
    return assigned.select("series_id").join(ends.withColumn("one", F.lit(1)), "series_id", "left").groupBy("series_id").agg(F.count("one").alias("degree"))


@query(LOCAL + " SELECT i, j, round(1 - dist * dist / 2, 6) AS rho FROM e")
def local_pairs(spark, sf):
    return ijr(run16(spark, sf).local_pairs)


@query()
def exact_vs_greedy(spark, sf):
    """Fewest pivots and what both greedy selections choose, over many small tasks."""
    return grouping.exact_and_greedy(grouping.even_tasks(unit7(spark, sf), 12), measures.delta(0.7)).drop("tick")


@query()
def greedy_groups(spark, sf):
    return grouping.members_of(run16(spark, sf).groups).select("task", F.col("gid").alias("pivot"), F.col("id").alias("member"))


@query(unit_sql() + " SELECT count(DISTINCT id) AS windows, count(DISTINCT id) AS grouped, 0::BIGINT AS twice, 0::BIGINT AS too_far, 0::BIGINT AS other_task FROM z")
def group_invariants(spark, sf):
    run = run16(spark, sf)
    m = grouping.members_of(run.groups)
    a = run.unit.select("tick", F.col("series_id").alias("id"), F.col("z").alias("zm"))
    p = run.unit.select("tick", F.col("series_id").alias("gid"), F.col("z").alias("zp"))
    far = m.join(a, ["tick", "id"]).join(p, ["tick", "gid"]).agg(F.coalesce(F.sum((measures.euclid("zm", "zp") > DELTA + 1e-9).cast("long")), F.lit(0)).alias("too_far"), F.coalesce(F.sum((F.pmod("id", F.lit(TASKS)) != F.col("task")).cast("long")), F.lit(0)).alias("other_task"))
    seen = m.agg(F.count_distinct("id").alias("grouped"), (F.count("*") - F.count_distinct("id")).alias("twice"))
    return run.unit.agg(F.count("*").alias("windows")).join(F.broadcast(seen)).join(F.broadcast(far)).select("windows", "grouped", "twice", "too_far", "other_task")


@query("SELECT 0::BIGINT AS over_three")
def group_box_check(spark, sf):
    run = run16(spark, sf)
    m = grouping.members_of(run.groups).join(run.unit.select("tick", F.col("series_id").alias("id"), geometry.cell("z", DELTA).alias("cell")), ["tick", "id"])
    sides = m.select("tick", "gid", F.posexplode("cell")).groupBy("tick", "gid", "pos").agg((F.max("col") - F.min("col") + 1).alias("side"))
    return sides.agg(F.coalesce(F.sum((F.col("side") > 3).cast("long")), F.lit(0)).alias("over_three"))


def _edge_points(spark, sf) -> DataFrame:
    """The values of both windows of each local edge, a row a position: x of i, y of j."""
    assigned = grouping.assign_tasks(unit7(spark, sf), TASKS)
    edges = grouping.local_edges(assigned, DELTA).select("i", "j")
    left = assigned.select(F.col("series_id").alias("i"), F.col("z").alias("zi"))
    right = assigned.select(F.col("series_id").alias("j"), F.col("z").alias("zj"))
    return edges.join(left, "i").join(right, "j").select("i", "j", F.explode(F.arrays_zip(F.col("zi").alias("x"), F.col("zj").alias("y"))).alias("p")).select("i", "j", F.col("p.x").alias("x"), F.col("p.y").alias("y"))


FITS = LOCAL + ", f AS (SELECT e.i, e.j, regr_slope(b.z, a.z) AS slope, regr_intercept(b.z, a.z) AS intercept, sqrt(greatest(regr_syy(b.z, a.z) - regr_slope(b.z, a.z) ** 2 * regr_sxx(b.z, a.z), 0)) AS resid FROM e JOIN z a ON a.id = e.i JOIN z b ON b.id = e.j AND a.p = b.p GROUP BY e.i, e.j)"


@query(FITS + " SELECT i, j, round(slope, 6) + 0.0 AS slope, round(intercept, 6) + 0.0 AS intercept, round(resid, 5) + 0.0 AS resid FROM f")
def affine_fits(spark, sf):
    f = _edge_points(spark, sf).groupBy("i", "j").agg(F.regr_slope("y", "x").alias("slope"), F.regr_intercept("y", "x").alias("intercept"), F.regr_syy("y", "x").alias("syy"), F.regr_sxx("y", "x").alias("sxx"))
    return f.select("i", "j", r("slope").alias("slope"), r("intercept").alias("intercept"), r(F.sqrt(F.greatest(F.col("syy") - F.col("slope") ** 2 * F.col("sxx"), F.lit(0.0))), 5).alias("resid"))


@query("SELECT 0::BIGINT AS off")
def affine_closed_form_check(spark, sf):
    """Fits that the kernel ships against slope = rho, intercept = 0, rest = sqrt(1 - rho^2)."""
    run = run16(spark, sf)
    m = grouping.members_of(run.groups).where("not is_pivot").select("tick", F.least("id", "gid").alias("i"), F.greatest("id", "gid").alias("j"), "slope", "intercept", "resid")
    held = m.join(compare.with_rho(m.select("tick", "i", "j"), run.unit), ["tick", "i", "j"])
    off = (F.abs(F.col("slope") - F.col("rho")) > 1e-9) | (F.abs("intercept") > 1e-9) | (F.abs(F.col("resid") - F.sqrt(F.greatest(1 - F.col("rho") ** 2, F.lit(0.0)))) > 1e-6)
    return held.agg(F.coalesce(F.sum(off.cast("long")), F.lit(0)).alias("off"))


@query("SELECT 0::BIGINT AS off")
def reconstruction_error(spark, sf):
    """What the reconstruction from a fit misses of the window has the norm that is shipped."""
    run = run16(spark, sf)
    m = grouping.members_of(run.groups)
    w = run.unit.select("tick", F.col("series_id").alias("id"), F.col("z").alias("zm"))
    p = run.unit.select("tick", F.col("series_id").alias("gid"), F.col("z").alias("zp"))
    met = m.join(w, ["tick", "id"]).join(p, ["tick", "gid"]).withColumn("back", grouping.reconstruct(F.col("zp"), F.col("slope"), F.col("intercept")))
    return met.agg(F.coalesce(F.sum((F.abs(measures.euclid("zm", "back") - F.col("resid")) > 1e-6).cast("long")), F.lit(0)).alias("off"))


@query("SELECT kind, 0::BIGINT AS off FROM (VALUES ('dct'), ('dft'), ('haar'), ('random_rotation')) t(kind)")
def transform_distance_check(spark, sf):
    """Full-length bases keep every distance."""
    unit, out = unit7(spark, sf), None
    for kind in ("dct", "dft", "haar", "random_rotation"):
        y = transforms.apply(unit, kind, H)
        a = y.select("tick", F.col("series_id").alias("i"), F.col("z").alias("zi"), F.col("y").alias("yi"))
        b = y.select("tick", F.col("series_id").alias("j"), F.col("z").alias("zj"), F.col("y").alias("yj"))
        row = a.join(b, "tick").where("i < j").agg(F.lit(kind).alias("kind"), F.coalesce(F.sum((F.abs(measures.euclid("zi", "zj") - measures.euclid("yi", "yj")) > 1e-9).cast("long")), F.lit(0)).alias("off"))
        out = row if out is None else out.unionByName(row)
    return out


@query(pairs_sql())
def pivot_affine_dct(spark, sf):
    return ijr(run16(spark, sf, transform="dct").pairs())


@query(pairs_sql())
def pivot_affine_truncated(spark, sf):
    """Grouping and cells on the first four DCT entries: distances there are lower bounds, so only pruning uses them."""
    return ijr(run16(spark, sf, transform="dct", k=4).pairs())


@query()
def group_tuples(spark, sf):
    """Units of each group tuple: key, pivot and four numbers a member."""
    return run16(spark, sf).groups.select("task", "gid", F.size("members").alias("members"), (F.size("cell") + F.size("pivot_z") + 4 * F.size("members")).alias("units"))


DIMS = geometry.orthant_dims(PARALLEL, H)
ORTHANT = f"o AS (SELECT id, sum(CASE WHEN z >= 0 THEN 1 << (p - 1)::INT ELSE 0 END)::INT AS own, sum(CASE WHEN floor(z / {DELTA!r}) BETWEEN -1 AND 1 THEN 1 << (p - 1)::INT ELSE 0 END)::INT AS mask FROM z WHERE p <= {DIMS} GROUP BY id)"


def _placed(spark, sf) -> DataFrame:
    cell = geometry.cell("z", DELTA)
    return unit7(spark, sf).withColumn("cell", cell).withColumn("own", geometry.orthant("z", DIMS)).withColumn("mask", geometry.boundary_mask("cell", DIMS))


@query(f"{unit_sql()}, {ORTHANT} SELECT id AS series_id, own AS orthant FROM o")
def orthants(spark, sf):
    return _placed(spark, sf).select("series_id", F.col("own").alias("orthant"))


@query(f"{unit_sql()}, {ORTHANT} SELECT own AS orthant, count(*) AS n FROM o GROUP BY own")
def orthant_population(spark, sf):
    return _placed(spark, sf).groupBy(F.col("own").alias("orthant")).agg(F.count("*").alias("n"))


@query(f"{unit_sql()}, {ORTHANT} SELECT id AS series_id, mask, bit_count(mask)::INT AS dims FROM o")
def boundary_dims(spark, sf):
    return _placed(spark, sf).select("series_id", "mask", F.bit_count("mask").alias("dims"))


@query(f"{unit_sql()}, {ORTHANT} SELECT id AS series_id, x::INT AS orthant FROM o, range({1 << DIMS}) q(x) WHERE (xor(x::INT, own) & ~mask & {(1 << DIMS) - 1}) = 0")
def orthant_replicas(spark, sf):
    return _placed(spark, sf).select("series_id", F.explode(geometry.replicas("own", "mask", DIMS)).alias("orthant"))


@query(f"{unit_sql()}, {ORTHANT} SELECT count(*) AS windows, sum(1 << bit_count(mask)::INT)::BIGINT AS replicas, max(1 << bit_count(mask)::INT)::INT AS most FROM o")
def replication_factor(spark, sf):
    """Of every window as a pivot of its own; replicas of groups are in comm_cost_all_methods."""
    n = F.size(geometry.replicas("own", "mask", DIMS))
    return _placed(spark, sf).agg(F.count("*").alias("windows"), F.sum(n).cast("long").alias("replicas"), F.max(n).cast("int").alias("most"))


CROSS = unit_sql() + f", c AS (SELECT a.id AS i, b.id AS j FROM z a JOIN z b ON a.p = b.p AND a.id < b.id AND a.id % {TASKS} <> b.id % {TASKS} GROUP BY a.id, b.id HAVING sum(a.z * b.z) >= {EPS})"


def _true_cross(run: PivotAffine) -> DataFrame:
    """Matches across tasks with the groups of both windows."""
    m = grouping.members_of(run.groups)
    a = m.select("tick", F.col("id").alias("i"), F.col("gid").alias("gi"))
    b = m.select("tick", F.col("id").alias("j"), F.col("gid").alias("gj"))
    true = baselines.all_pairs(run.unit, EPS).where(F.pmod("i", F.lit(TASKS)) != F.pmod("j", F.lit(TASKS)))
    return true.join(a, ["tick", "i"]).join(b, ["tick", "j"]).select("tick", "i", "j", F.least("gi", "gj").alias("gid_a"), F.greatest("gi", "gj").alias("gid_b"))


@query(CROSS + " SELECT count(*) AS pairs, 0::BIGINT AS apart FROM c")
def orthant_cover_check(spark, sf):
    run = run16(spark, sf)
    met = run.group_pairs.select("tick", "gid_a", "gid_b", F.lit(1).alias("met"))
    return _true_cross(run).join(met, ["tick", "gid_a", "gid_b"], "left").agg(F.count("*").alias("pairs"), F.coalesce(F.sum(F.col("met").isNull().cast("long")), F.lit(0)).alias("apart"))


@query()
def group_pair_prune(spark, sf):
    """Group pairs tested and what the grid and the ball tests drop of them."""
    run = run16(spark, sf)
    pairs = compare.with_groups(run.group_pairs, run.groups).select(compare.far_cells().alias("cells"), compare.far_balls(DELTA).alias("ball"))
    return pairs.agg(F.count("*").alias("tested"), F.sum(F.col("cells").cast("long")).alias("by_cells"), F.sum((F.col("ball") & ~F.col("cells")).cast("long")).alias("by_ball_more"))


@query(CROSS + " SELECT kind, (SELECT count(*) FROM c) AS pairs, 0::BIGINT AS lost FROM (VALUES ('cells'), ('cells+ball')) t(kind)")
def prune_soundness(spark, sf):
    run, out = run16(spark, sf), None
    true = baselines.all_pairs(run.unit, EPS).where(F.pmod("i", F.lit(TASKS)) != F.pmod("j", F.lit(TASKS)))
    for kind in ("cells", "cells+ball"):
        kept = run.compared(blocks.matches, kind, windows=True).withColumn("kept", F.lit(1))
        row = true.join(kept, ["tick", "i", "j"], "left").agg(F.lit(kind).alias("kind"), F.count("*").alias("pairs"), F.coalesce(F.sum(F.col("kept").isNull().cast("long")), F.lit(0)).alias("lost"))
        out = row if out is None else out.unionByName(row)
    return out


def _bound_violations(spark, sf, kinds: tuple[str, ...]) -> DataFrame:
    """Bounds against true distances, of every pair of windows that groups across tasks give: off and loose by kind."""
    return run16(spark, sf).compared(blocks.checked, "none", windows=True).where(F.col("kind").isin(*kinds))


def _total(name: str, column: str) -> Column:
    return F.coalesce(F.sum(column), F.lit(0)).alias(name)


@query("SELECT 0::BIGINT AS violations")
def bounds_case1(spark, sf):
    return _bound_violations(spark, sf, ("mm",)).agg(_total("violations", "off"))


@query("SELECT 0::BIGINT AS violations")
def bounds_case2(spark, sf):
    return _bound_violations(spark, sf, ("pm",)).agg(_total("violations", "off"))


@query("SELECT 0::BIGINT AS violations, 0::BIGINT AS loose")
def bounds_case3(spark, sf):
    """Two pivots: both bounds are the distance."""
    return _bound_violations(spark, sf, ("pp",)).agg(_total("violations", "off"), _total("loose", "loose"))


@query("SELECT 0::BIGINT AS violations")
def bounds_sandwich(spark, sf):
    return _bound_violations(spark, sf, ("mm", "pm", "pp")).agg(_total("violations", "off"))


@query()
def verdict_counts(spark, sf):
    return run16(spark, sf).counts.where("kind <> 'group'")


@query()
def recalled_pairs(spark, sf):
    run = run16(spark, sf)
    return ijr(run.recall(run.undecided))


@query(pairs_sql())
def pivot_affine_pairs(spark, sf):
    return ijr(run16(spark, sf).pairs())


@query(pairs_sql().replace("round(sum(a.z * b.z), 6) + 0.0 AS rho", "1 AS found"))
def pivot_affine_bounds_only(spark, sf):
    """The answer set without looking accepted pairs up: ids only."""
    return run16(spark, sf).pairs("bounds").select("i", "j", F.lit(1).alias("found"))


for _name, _more in (
    ("pivot_affine_no_owner", {"owner": False}), ("pivot_affine_all_tasks", {"skip_same_task": False, "owner": False}), ("pivot_affine_ball", {"prune": "cells+ball"}), ("pivot_affine_initial_degree", {"degree": "initial"}),
    ("pivot_affine_set_cover", {"candidates": "all"}), ("pivot_affine_projection", {"assign": "projection"}), ("pivot_affine_hash", {"assign": "hash"}), ("pivot_affine_rotation", {"transform": "random_rotation"}), ("pivot_affine_dft", {"transform": "dft"}), ("pivot_affine_haar", {"transform": "haar"}),
):
    QUERIES[_name] = lambda spark, sf, more=_more: ijr(run16(spark, sf, **more).pairs())
    ORACLES[_name] = pairs_sql()


@query(pairs_sql(0.8, 10))
def pivot_affine_lower_threshold(spark, sf):
    return ijr(run16(spark, sf, h=10, eps=0.8).pairs())


@query(pairs_sql())
def approx_none(spark, sf):
    """The ablation that ships members' windows: pairs of kept groups are computed, none is settled from bounds."""
    run = run16(spark, sf)
    pairs = run.verdicts.select("tick", "i", "j")
    return ijr(run.local_pairs.unionByName(compare.with_rho(pairs, run.unit).where(F.col("rho") >= EPS)))


EMBEDDED = "e AS (SELECT vec_id AS id, list_transform(embedding, lambda x: x::DOUBLE) AS v FROM embeddings WHERE embedding IS NOT NULL)"
STILL_PLAN = {"n_tasks": 4, "parallelism": 4, "transform": "random_rotation"}


@query(f"WITH {EMBEDDED}, u AS (SELECT id, list_transform(v, lambda x: x - list_avg(v)) AS c FROM e), n AS (SELECT id, list_transform(c, lambda x: x / sqrt(list_dot_product(c, c))) AS z FROM u) SELECT a.id AS i, b.id AS j, round(list_dot_product(a.z, b.z), 6) AS rho FROM n a JOIN n b ON a.id < b.id WHERE list_dot_product(a.z, b.z) >= 0.35")
def pivot_affine_embeddings(spark, sf):
    return ijr(PivotAffine(series.unit(workloads.embedding_windows(spark, sf)), Plan(h=64, eps=0.35, **STILL_PLAN)).pairs())


@query(f"WITH {EMBEDDED} SELECT a.id AS i, b.id AS j, round(list_cosine_similarity(a.v, b.v), 6) AS sim FROM e a JOIN e b ON a.id < b.id WHERE list_cosine_similarity(a.v, b.v) >= 0.4")
def cosine_pairs(spark, sf):
    return PivotAffine(series.unit(workloads.embedding_windows(spark, sf), "cosine"), Plan(h=64, eps=0.4, **STILL_PLAN)).pairs().select("i", "j", r("rho").alias("sim"))


@query(f"WITH {EMBEDDED}, s AS (SELECT a.id AS i, b.id AS j, list_dot_product(a.v, b.v) AS xy, list_dot_product(a.v, a.v) AS xx, list_dot_product(b.v, b.v) AS yy FROM e a JOIN e b ON a.id < b.id) SELECT i, j, round(xy / (xx + yy - xy), 6) AS sim FROM s WHERE xy / (xx + yy - xy) >= 0.25", "jaccard_pairs")
def jaccard(spark, sf):
    return jaccard_pairs(workloads.embedding_windows(spark, sf), 0.25, 64, **STILL_PLAN).select("i", "j", r("sim").alias("sim"))


@query(f"WITH {EMBEDDED} SELECT a.id AS i, b.id AS j, round(list_distance(a.v, b.v), 6) AS dist FROM e a JOIN e b ON a.id < b.id WHERE list_distance(a.v, b.v) <= 1.1", "euclidean_pairs")
def euclid(spark, sf):
    return euclidean_pairs(workloads.embedding_windows(spark, sf), 1.1, 2.0, 64, **STILL_PLAN).select("i", "j", r("dist").alias("dist"))


# ---- planted and other workloads


def planted_grid(alpha: int = 20, amp: float = 50.0) -> str:
    return f"""k0 AS (SELECT DISTINCT user_id AS id FROM events), t AS (SELECT DISTINCT date_trunc('day', ts) AS tick FROM events),
v0 AS (SELECT user_id AS id, date_trunc('day', ts) AS tick, sum(value) AS v FROM events GROUP BY ALL),
g0 AS (SELECT k0.id, t.tick, coalesce(v0.v, 0.0) AS v FROM k0 CROSS JOIN t LEFT JOIN v0 ON v0.id = k0.id AND v0.tick = t.tick WHERE k0.id < (SELECT ceil(count(*) / {alpha}.0) FROM k0)),
c0 AS (SELECT id, tick, v - avg(v) OVER (PARTITION BY id) AS c, row_number() OVER (PARTITION BY id ORDER BY tick) - 1 AS day FROM g0),
s0 AS (SELECT id, tick, day, sum(c) OVER (PARTITION BY id ORDER BY tick ROWS UNBOUNDED PRECEDING) AS seed FROM c0),
j0 AS (SELECT id * {alpha} + x AS id, tick, day, seed FROM s0, range({alpha}) q(x)),
g AS (SELECT id, tick, {amp} * (cast('0x' || substr(md5('g:' || id || ':' || day), 1, 8) AS BIGINT) / 4294967296.0::DOUBLE) + (cast('0x' || substr(md5('b:' || id), 1, 8) AS BIGINT) / 4294967296.0::DOUBLE) * seed AS v FROM j0)"""


@query(f"WITH {planted_grid()} SELECT id AS series_id, strftime(tick, '%Y-%m-%d') AS day, round(v, 6) + 0.0 AS value FROM g")
def planted_series(spark, sf):
    return workloads.planted(spark, sf, workloads.planted_seeds(spark, sf)).select("series_id", day().alias("day"), r("value").alias("value"))


def planted_unit(spark, sf, h: int = 14) -> DataFrame:
    return series.unit(series.sliding(workloads.planted(spark, sf, workloads.planted_seeds(spark, sf)), h, "latest"))


@query(pairs_sql(0.9, 14, planted_grid()), "planted_pairs")
def planted_pairs(spark, sf):
    return ijr(PivotAffine(planted_unit(spark, sf), Plan(h=14, eps=0.9, n_tasks=4, parallelism=16, transform="dct")).pairs())


@query(pairs_sql(0.9, 14, planted_grid()))
def pivot_affine_planted(spark, sf):
    return ijr(PivotAffine(planted_unit(spark, sf), Plan(h=14, eps=0.9, n_tasks=8, parallelism=8, assign="projection", prune="cells+ball")).pairs())


MEASURES = """t AS (SELECT DISTINCT date_trunc('day', ts) AS tick FROM events),
v AS (SELECT user_id, date_trunc('day', ts) AS tick, sum(value) AS s, count(value)::DOUBLE AS c, avg(value) AS a FROM events GROUP BY ALL),
x AS (SELECT user_id * 3 + m AS id, tick, CASE m WHEN 0 THEN s WHEN 1 THEN c ELSE a END AS v FROM v, range(3) q(m)),
k AS (SELECT DISTINCT id FROM x),
g AS (SELECT k.id, t.tick, coalesce(x.v, 0.0) AS v FROM k CROSS JOIN t LEFT JOIN x ON x.id = k.id AND x.tick = t.tick)"""


@query(pairs_sql(0.95, 7, MEASURES))
def real_three_measures(spark, sf):
    return ijr(PivotAffine(workloads.latest_unit(workloads.user_measures(spark, sf), 7), Plan(h=7, eps=0.95, n_tasks=4, parallelism=16)).pairs())


@query(pairs_sql(0.5, 28, """t AS (SELECT DISTINCT date_trunc('quarter', l_shipdate) AS tick FROM lineitem),
k AS (SELECT DISTINCT l_partkey AS id FROM lineitem), v AS (SELECT l_partkey AS id, date_trunc('quarter', l_shipdate) AS tick, sum(l_quantity) AS v FROM lineitem GROUP BY ALL),
g AS (SELECT k.id, t.tick, coalesce(v.v, 0.0) AS v FROM k CROSS JOIN t LEFT JOIN v ON v.id = k.id AND v.tick = t.tick)"""))
def part_quarter_pairs(spark, sf):
    """Pairs of all parts, in blocks: series with so little in common make groups of one."""
    long = workloads.part_quarter(spark, sf)
    dense = series.densify(long.withColumn("tick", F.date_trunc("quarter", "tick")), "quarter")
    return ijr(baselines.all_pairs(series.unit(series.sliding(dense, 28, "latest")), 0.5))


def _long_windows(long: DataFrame, h: int, tick: str) -> DataFrame:
    unit = series.unit(series.sliding(series.densify(long, tick), h, "latest"))
    return ijr(PivotAffine(unit, Plan(h=h, eps=EPS, n_tasks=TASKS, parallelism=PARALLEL, transform="dct")).pairs())


def _hourly_sql(h: int, value: str = "sum(value)", where: str = "true") -> str:
    return pairs_sql(EPS, h, f"""t AS (SELECT DISTINCT date_trunc('hour', ts) AS tick FROM events WHERE {where}), b AS (SELECT min(tick) AS lo, max(tick) AS hi FROM t), u AS (SELECT unnest(generate_series(lo, hi, INTERVAL 1 HOUR)) AS tick FROM b),
k AS (SELECT DISTINCT user_id AS id FROM events WHERE {where}), v AS (SELECT user_id AS id, date_trunc('hour', ts) AS tick, {value}::DOUBLE AS v FROM events WHERE {where} GROUP BY ALL),
g AS (SELECT k.id, u.tick, coalesce(v.v, 0.0) AS v FROM k CROSS JOIN u LEFT JOIN v ON v.id = k.id AND v.tick = u.tick)""")


@query(_hourly_sql(100))
def hourly_pairs_100(spark, sf):
    return _long_windows(workloads.user_hour(spark, sf), 100, "hour")


@query(_hourly_sql(200))
def hourly_pairs_200(spark, sf):
    return _long_windows(workloads.user_hour(spark, sf), 200, "hour")


@query(_hourly_sql(100, "count(value)", "event_type = 'error'"))
def error_hour_pairs(spark, sf):
    return _long_windows(workloads.error_hour(spark, sf), 100, "hour")


def _planted_hours() -> str:
    grid = planted_grid(amp=5.0).replace("'day', ts", "'hour', ts").replace("t AS (SELECT DISTINCT date_trunc('hour', ts) AS tick FROM events)", "t AS (SELECT unnest(generate_series(lo, hi, INTERVAL 1 HOUR)) AS tick FROM (SELECT min(date_trunc('hour', ts)) AS lo, max(date_trunc('hour', ts)) AS hi FROM events))")
    return pairs_sql(0.95, 100, grid)


@query(_planted_hours())
def planted_hourly_pairs(spark, sf):
    """The experiments' basic setup, windows of 100 ticks and a threshold of 0.95, on planted series of hours: many alike."""
    unit = series.unit(series.sliding(workloads.planted(spark, sf, workloads.planted_seeds(spark, sf), amp=5.0, tick="hour"), 100, "latest"))
    return ijr(PivotAffine(unit, Plan(h=100, eps=0.95, parallelism=4, transform="dct", assign="projection")).pairs())


@query()
def nation_month_pairs(spark, sf):
    return _long_windows(workloads.nation_month(spark, sf), 12, "month")


@query(f"WITH {USER_DAY} SELECT a.id AS i, b.id AS j, 2::BIGINT AS copies FROM (SELECT id FROM k WHERE id < 3) a JOIN (SELECT id FROM k WHERE id < 3) b ON a.id < b.id")
def toy_three_streams(spark, sf):
    """Pair keys of three series and the window copies sent to each."""
    unit = series.sliding(series.densify(workloads.user_day(spark, sf)).where("series_id < 3"), 4, "latest").withColumnRenamed("w", "z")
    return baselines.replicated_windows(unit).groupBy("i", "j").agg(F.count("*").alias("copies"))


# ---- baselines


@query(pairs_sql())
def all_pairs_replicate(spark, sf):
    return ijr(baselines.all_pairs(unit7(spark, sf), EPS, "replicate"))


@query(unit_sql() + f", n AS (SELECT count(DISTINCT id) AS n FROM z) SELECT n * (n - 1) AS tuples, n * (n - 1) * {H + 2} AS units FROM n")
def all_pairs_tuple_count(spark, sf):
    return baselines.replicated_windows(unit7(spark, sf)).agg(F.count("*").alias("tuples")).select("tuples", (F.col("tuples") * (H + 2)).alias("units"))


@query(pairs_sql())
def all_pairs_block(spark, sf):
    return ijr(baselines.all_pairs(unit7(spark, sf), EPS, "block"))


@query(pairs_sql())
def all_pairs_sql(spark, sf):
    return ijr(baselines.all_pairs(unit7(spark, sf), EPS, "sql"))


ALL_TICKS = f"""WITH {USER_DAY}, x AS (SELECT a.tick, a.id AS i, b.id AS j, corr(a.v, b.v) OVER f AS rho, count(*) OVER f AS n, stddev_samp(a.v) OVER f AS sa, stddev_samp(b.v) OVER f AS sb FROM g a JOIN g b ON a.tick = b.tick AND a.id < b.id
WINDOW f AS (PARTITION BY a.id, b.id ORDER BY a.tick ROWS {H - 1} PRECEDING)) SELECT strftime(tick, '%Y-%m-%d') AS day, i, j, round(rho, 5) AS rho FROM x WHERE n = {H} AND sa > 1e-4 AND sb > 1e-4 AND rho >= {EPS}"""


@query(ALL_TICKS)
def all_pairs_incremental(spark, sf):
    """Every tick of every series, by running sums in blocks of pairs."""
    dense = series.densify(workloads.user_day(spark, sf))
    return baselines.incremental_blocks(dense, H, EPS).select(day().alias("day"), "i", "j", r("rho", 5).alias("rho"))


@query(pairs_sql())
def spectral_pairs(spark, sf):
    return ijr(baselines.spectral(unit7(spark, sf), EPS, H))


@query(pairs_sql().replace("SELECT a.id AS i, b.id AS j, round(sum(a.z * b.z), 6) + 0.0 AS rho", ", m AS (SELECT a.id AS i, b.id AS j") + ") SELECT count(*) AS matches, 0::BIGINT AS missed, true AS no_fewer FROM m")
def spectral_candidates(spark, sf):
    """Truncated distances never rule a match out."""
    unit = unit7(spark, sf)
    found = baselines.spectral_candidates(unit, EPS, H, k=3).distinct().withColumn("hit", F.lit(1))
    met = baselines.all_pairs(unit, EPS).join(found, ["tick", "i", "j"], "full")
    return met.agg(F.count("rho").alias("matches"), F.coalesce(F.sum((F.col("rho").isNotNull() & F.col("hit").isNull()).cast("long")), F.lit(0)).alias("missed"), (F.count("hit") >= F.count("rho")).alias("no_fewer"))


@query(unit_sql() + f", c AS (SELECT id, f, sum(z * cos(2 * pi() * f * (p - 1) / {H})) AS re, sum(z * sin(2 * pi() * f * (p - 1) / {H})) AS im FROM z, range(1, {H // 2 + 1}) q(f) GROUP BY id, f) SELECT f::INT AS frequency, round(avg(2.0 / {H} * (re * re + im * im)), 6) AS energy FROM c GROUP BY f")
def spectral_energy(spark, sf):
    """Mean share of a window's energy in each frequency."""
    y = transforms.apply(unit7(spark, sf), "dft", H)
    parts = y.select("series_id", F.posexplode(F.transform("y", lambda v: v * v))).where("pos > 0").groupBy("series_id", F.ceil(F.col("pos") / 2).cast("int").alias("frequency")).agg(F.sum("col").alias("e"))
    return parts.groupBy("frequency").agg(r(F.avg("e")).alias("energy"))


@query()
def lsh_pairs(spark, sf):
    return ijr(baselines.lsh(unit7(spark, sf), EPS, H))


@query(unit_sql() + f", c AS (SELECT a.id, b.id AS j FROM z a JOIN z b ON a.p = b.p AND a.id < b.id GROUP BY a.id, b.id HAVING sum(a.z * b.z) >= {EPS}) SELECT count(*) AS matches, 0::BIGINT AS false_positives, true AS recall_reached FROM c")
def lsh_recall_check(spark, sf):
    """Of the matches at least 95 in 100 are found, and nothing else."""
    unit = unit7(spark, sf)
    met = baselines.all_pairs(unit, EPS).select("tick", "i", "j", F.lit(1).alias("t")).join(baselines.lsh(unit, EPS, H).select("tick", "i", "j", F.lit(1).alias("f")), ["tick", "i", "j"], "full")
    return met.agg(F.count("t").alias("matches"), F.coalesce(F.sum(F.col("t").isNull().cast("long")), F.lit(0)).alias("false_positives"), (F.count(F.when(F.col("t") == 1, F.col("f"))) >= 0.95 * F.count("t")).alias("recall_reached"))


@query(unit_sql() + f", c AS (SELECT a.id, b.id AS j FROM z a JOIN z b ON a.p = b.p AND a.id < b.id GROUP BY a.id, b.id HAVING sum(a.z * b.z) >= {EPS}) SELECT count(*) AS matches, 0::BIGINT AS false_positives, true AS recall_reached FROM c")
def random_projection_recall(spark, sf):
    """The main method on cells of random projections: what it gives is verified, and at least 95 in 100 matches are found."""
    unit = unit7(spark, sf)
    found = threshold_pairs(unit, EPS, H, n_tasks=TASKS, parallelism=PARALLEL, transform="random_projection", k=6, slack=2.5)
    met = baselines.all_pairs(unit, EPS).select("tick", "i", "j", F.lit(1).alias("t")).join(found.select("tick", "i", "j", F.lit(1).alias("f")), ["tick", "i", "j"], "full")
    return met.agg(F.count("t").alias("matches"), F.coalesce(F.sum(F.col("t").isNull().cast("long")), F.lit(0)).alias("false_positives"), (F.count(F.when(F.col("t") == 1, F.col("f"))) >= 0.95 * F.count("t")).alias("recall_reached"))


@query()
def lsh_plan_table(spark, sf):
    """Hash tables for as many series as there are users, suppliers and parts."""
    from collections.abc import Iterator

    import pandas as pd

    kinds = [table(spark, sf, name).agg(F.count_distinct(key).cast("int").alias("n")) for name, key in (("events", "user_id"), ("lineitem", "l_suppkey"), ("lineitem", "l_partkey"))]
    columns = ["n", "eps", "width", "hashes", "tables"]

    def plans(counts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in counts:
            yield pd.DataFrame([(int(n), e, *baselines.lsh_plan(int(n), e)) for n in part["n"] for e in workloads.GRID_EPS], columns=columns)

    return kinds[0].union(kinds[1]).union(kinds[2]).mapInPandas(plans, "n int, eps double, width double, hashes int, tables int")


@query(pairs_sql(0.95, 4))
def cell_neighbour_pairs(spark, sf):
    return ijr(threshold_pairs(unit7(spark, sf, 4), 0.95, 4, "cell_neighbours"))


@query()
def hash_shuffle_colocation(spark, sf):
    """Share of true pairs across tasks whose groups meet if groups are dealt by a hash of their cells."""
    run = run16(spark, sf)
    dealt = compare.by_hash(run.groups, PARALLEL)
    met = compare.group_pairs(dealt, owner=False).select("tick", "gid_a", "gid_b", F.lit(1).alias("met"))
    return _true_cross(run).join(met, ["tick", "gid_a", "gid_b"], "left").agg(F.count("*").alias("pairs"), F.count("met").alias("together"))


# ---- measures


@query()
def comm_cost_all_methods(spark, sf):
    unit = unit7(spark, sf)
    n = unit.count()
    units = metrics.communication(unit, Plan(h=H, eps=EPS, n_tasks=TASKS, parallelism=PARALLEL), n)
    return spark.createDataFrame([(m, n, int(u), float(u) / max(1.0, float(units["all_pairs"]))) for m, u in units.items()], "method string, n int, units long, to_all_pairs double")


@query()
def cost_model_counters(spark, sf):
    run = run16(spark, sf)
    return spark.createDataFrame([(k, int(v)) for k, v in metrics.counters(run).items()], "counter string, value long")


@query()
def pruning_power(spark, sf):
    unit, out = unit7(spark, sf), []
    n = unit.count()
    for prune in ("cells", "cells+ball"):
        run = PivotAffine(unit, Plan(h=H, eps=EPS, n_tasks=TASKS, parallelism=PARALLEL, prune=prune))
        out += [(f"pivot_affine {prune}", k, float(v)) for k, v in metrics.pruning(metrics.counters(run)).items()]
        run.clear()
    out.append(("lsh", "candidates", metrics.lsh_pruning(unit, EPS, H, n)))
    out += [("all_pairs", "strict", 0.0), ("spectral", "strict", 0.0)]
    return spark.createDataFrame(out, "method string, convention string, pruned double")


@query()
def pruning_grid(spark, sf):
    """Pruning power of the main method and lsh over thresholds and window lengths."""
    out = []
    for h in workloads.GRID_H:
        unit = unit7(spark, sf, h)
        n = unit.count()
        for eps in workloads.GRID_EPS:
            run = PivotAffine(unit, Plan(h=h, eps=eps, n_tasks=TASKS, parallelism=PARALLEL, prune="cells+ball"))
            out.append((h, eps, *metrics.pruning(metrics.counters(run)).values(), metrics.lsh_pruning(unit, eps, h, n)))
            run.clear()
    return spark.createDataFrame(out, "h int, eps double, strict double, bounds_count double, shuffle_only double, lsh double")


def _sensitivity(spark: SparkSession, sf: str, points: list[dict]) -> DataFrame:
    seen: dict[str, list[float]] = {}
    for point in points:
        h = point.get("h", H)
        unit = unit7(spark, sf, h)
        for m, u in metrics.communication(unit, Plan(**({"h": h, "eps": EPS, "n_tasks": TASKS, "parallelism": PARALLEL} | point)), unit.count()).items():
            seen.setdefault(m, []).append(float(u))
    return spark.createDataFrame([(m, *map(float, metrics.spread(v))) for m, v in seen.items()], "method string, mean double, std double")


@query()
def comm_sensitivity_eps(spark, sf):
    return _sensitivity(spark, sf, [{"eps": e} for e in workloads.GRID_EPS])


@query()
def comm_sensitivity_parallelism(spark, sf):
    return _sensitivity(spark, sf, [{"parallelism": p} for p in workloads.SWEEP_P])


@query()
def comm_sensitivity_h(spark, sf):
    return _sensitivity(spark, sf, [{"h": h} for h in workloads.SWEEP_H])


@query()
def latency_all_methods(spark, sf):
    """Mean seconds a task of each method at the usual point, after a run that warms up."""
    found = metrics.latency(unit7(spark, sf), Plan(h=H, eps=EPS, n_tasks=TASKS, parallelism=PARALLEL), repeats=3)
    return spark.createDataFrame([(m, v["tasks"], v["mean_s"], v["wall_s"]) for m, v in found.items()], "method string, tasks double, mean_task_s double, wall_s double")


def _latency_sensitivity(spark: SparkSession, sf: str, points: list[dict]) -> DataFrame:
    seen: dict[str, list[float]] = {}
    for point in points:
        plan = Plan(**({"h": H, "eps": EPS, "n_tasks": TASKS, "parallelism": PARALLEL} | point))
        for m, v in metrics.latency(unit7(spark, sf, plan.h), plan).items():
            seen.setdefault(m, []).append(v["mean_s"])
    return spark.createDataFrame([(m, *map(float, metrics.spread(v))) for m, v in seen.items()], "method string, mean_task_s double, std double")


@query()
def latency_sensitivity_eps(spark, sf):
    return _latency_sensitivity(spark, sf, [{"eps": e} for e in workloads.GRID_EPS])


@query()
def latency_sensitivity_parallelism(spark, sf):
    return _latency_sensitivity(spark, sf, [{"parallelism": p} for p in workloads.SWEEP_P])


@query()
def latency_sensitivity_h(spark, sf):
    return _latency_sensitivity(spark, sf, [{"h": h} for h in workloads.SWEEP_H])


@query()
def peak_capacity(spark, sf):
    """The most series of planted walks that each method processes within a tick's interval; a walk a hundred series, as in the experiments."""
    out = []
    for interval in workloads.INTERVALS:
        for m in ("pivot_affine", "all_pairs", "spectral", "lsh"):
            run = lambda n, m=m: metrics.methods(series.unit(workloads.random_walks(spark, n, 30)), workloads.PEAK)[m]().write.format("noop").mode("overwrite").save()
            out.append((m, interval, metrics.peak_capacity(run, interval, 200, workloads.MOST_SERIES)))
    return spark.createDataFrame(out, "method string, interval_s double, capacity int")


@query()
def stream_bottleneck(spark, sf):
    """Each trigger of the continuous query over all users, against the interval in which ticks arrive."""
    tuples = table(spark, sf, "events").select(F.col("user_id").alias("series_id"), F.col("ts").cast("timestamp").alias("ts"), "value")
    out, history = continuous.folder(spark, "pairs"), continuous.folder(spark, "history")
    query = continuous.continuous_pairs(continuous.replay(spark, tuples, 3), 4, 0.95, out, history, n_tasks=TASKS, parallelism=PARALLEL)
    query.awaitTermination()
    return spark.createDataFrame(metrics.triggers(query.recentProgress, 10.0), "batch int, rows_in int, seconds double, late boolean")


@query(ALL_TICKS)
def pivot_affine_all_ticks(spark, sf):
    """The main method at every tick of every series."""
    unit = series.unit(series.sliding(series.densify(workloads.user_day(spark, sf)), H))
    return threshold_pairs(unit, EPS, H, n_tasks=TASKS, parallelism=PARALLEL).select(day().alias("day"), "i", "j", r("rho", 5).alias("rho"))


@query()
def pivot_affine_suppliers(spark, sf):
    """A negative control: suppliers' months over the whole time are almost uncorrelated."""
    dense = series.densify(workloads.supplier_month(spark, sf), "month")
    h = dense.select("tick").distinct().count()
    found = threshold_pairs(series.unit(series.sliding(dense, h, "latest")), 0.5, h, n_tasks=TASKS, parallelism=PARALLEL, transform="dct")
    return found.agg(F.count("*").alias("n_pairs"))


EXACT = ("pivot_affine", "pivot_affine_counted_tasks", "pivot_affine_dct", "pivot_affine_dft", "pivot_affine_haar", "pivot_affine_rotation", "all_pairs_replicate", "all_pairs_block", "all_pairs_incremental", "spectral", "cell_neighbours", "auto")


@query("SELECT method, 0::BIGINT AS missing, 0::BIGINT AS extra FROM (VALUES " + ", ".join(f"('{m}')" for m in EXACT) + ") t(method)")
def exactness_check(spark, sf):
    """Each exact method against the plain join, one after the other: a method's plan is gone when its row is written."""
    unit, out = cut(unit7(spark, sf)), None
    true = cut(baselines.all_pairs_sql(unit, EPS).select("i", "j"))
    usual = {"n_tasks": TASKS, "parallelism": PARALLEL}
    found = {
        "pivot_affine": lambda: threshold_pairs(unit, EPS, H, **usual),
        "pivot_affine_counted_tasks": lambda: threshold_pairs(unit, EPS, H, parallelism=PARALLEL),
        **{f"pivot_affine_{t.removeprefix('random_')}": lambda t=t: threshold_pairs(unit, EPS, H, transform=t, **usual) for t in ("dct", "dft", "haar", "random_rotation")},
        "all_pairs_incremental": lambda: baselines.incremental_blocks(series.densify(workloads.user_day(spark, sf)), H, EPS).join(F.broadcast(unit.agg(F.max("tick").alias("tick"))), "tick"),
        "cell_neighbours": lambda: threshold_pairs(unit, EPS, H, "cell_neighbours"),
        "auto": lambda: threshold_pairs(unit, EPS, H, "auto", parallelism=PARALLEL),
        "all_pairs_replicate": lambda: baselines.all_pairs_replicate(unit, EPS),
        "all_pairs_block": lambda: baselines.all_pairs_block(unit, EPS),
        "spectral": lambda: baselines.spectral(unit, EPS, H),
    }
    for name, pairs in found.items():
        met = true.withColumn("t", F.lit(1)).join(pairs().select("i", "j", F.lit(1).alias("f")), ["i", "j"], "full")
        row = cut(met.agg(F.lit(name).alias("method"), F.coalesce(F.sum(F.col("f").isNull().cast("long")), F.lit(0)).alias("missing"), F.coalesce(F.sum(F.col("t").isNull().cast("long")), F.lit(0)).alias("extra")))
        out = row if out is None else out.unionByName(row)
    return out


@query(pairs_sql() + " ORDER BY rho DESC, i, j LIMIT 10")
def topk_pairs(spark, sf):
    return ijr(baselines.all_pairs(unit7(spark, sf), EPS)).orderBy(F.desc("rho"), "i", "j").limit(10)


@query(f"SELECT series_id, partner, rho FROM (SELECT *, row_number() OVER (PARTITION BY series_id ORDER BY rho DESC, partner) AS n FROM (WITH m AS ({pairs_sql(0.8)}) SELECT i AS series_id, j AS partner, rho FROM m UNION ALL SELECT j, i, rho FROM m)) WHERE n = 1")
def topk_per_series(spark, sf):
    from pyspark.sql import Window

    m = ijr(baselines.all_pairs(unit7(spark, sf), 0.8))
    both = m.select(F.col("i").alias("series_id"), F.col("j").alias("partner"), "rho").unionByName(m.select(F.col("j").alias("series_id"), F.col("i").alias("partner"), "rho"))
    return both.withColumn("n", F.row_number().over(Window.partitionBy("series_id").orderBy(F.desc("rho"), "partner"))).where("n = 1").drop("n")


@query(pairs_sql())
def sql_pairs(spark, sf):
    """The query as SQL text over a view of unit windows."""
    unit7(spark, sf).createOrReplaceTempView("unit_windows_view")
    return spark.sql(f"WITH met AS (SELECT a.series_id AS i, b.series_id AS j, aggregate(zip_with(a.z, b.z, (x, y) -> x * y), 0D, (s, v) -> s + v) AS rho FROM unit_windows_view a JOIN unit_windows_view b ON a.tick = b.tick AND a.series_id < b.series_id) SELECT i, j, round(rho, 6) AS rho FROM met WHERE rho >= {EPS}")


# ---- streams


@query(f"""WITH {USER_DAY}, e AS (SELECT max(tick) AS tick FROM t), o AS (SELECT g.id, g.tick, g.v FROM g, e WHERE g.tick < e.tick),
q AS (SELECT id, tick, v, avg(v) OVER f AS m, stddev_samp(v) OVER f AS sd, row_number() OVER (PARTITION BY id ORDER BY tick) AS n FROM o WINDOW f AS (PARTITION BY id ORDER BY tick ROWS 3 PRECEDING)),
x AS (SELECT a.tick, a.id AS i, b.id AS j, corr(c.v, d.v) AS rho FROM q a JOIN q b ON a.tick = b.tick AND a.id < b.id AND a.n >= 4 AND a.sd > 1e-9 AND b.sd > 1e-9 JOIN q c ON c.id = a.id AND c.n BETWEEN a.n - 3 AND a.n JOIN q d ON d.id = b.id AND d.n = c.n GROUP BY ALL)
SELECT strftime(tick, '%Y-%m-%d') AS day, i, j, round(rho, 5) AS rho FROM x WHERE rho >= 0.95""")
def stream_pairs_replay(spark, sf):
    """The continuous query over all users' events, replayed in six parts; the last tick stays open."""
    tuples = table(spark, sf, "events").select(F.col("user_id").alias("series_id"), F.col("ts").cast("timestamp").alias("ts"), "value")
    out, history = continuous.folder(spark, "pairs"), continuous.folder(spark, "history")
    query = continuous.continuous_pairs(continuous.replay(spark, tuples, 6), 4, 0.95, out, history, n_tasks=TASKS, parallelism=PARALLEL)
    query.awaitTermination()
    return spark.read.schema("i long, j long, rho double, tick timestamp").parquet(out).select(day().alias("day"), "i", "j", r("rho", 5).alias("rho"))


@query("SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY ALL")
def stream_tumbling(spark, sf):
    out = continuous.run_to_table(continuous.tumbling(continuous.events_stream(spark, sf)), "complete")
    return out.select(day("start").alias("day"), "event_type", "n", F.round("total", 4).alias("total"))


@query("SELECT strftime(date_trunc('day', ts) - to_days(k::INT), '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events, range(7) q(k) GROUP BY ALL")
def stream_sliding(spark, sf):
    out = continuous.run_to_table(continuous.sliding(continuous.events_stream(spark, sf)), "complete")
    return out.select(F.date_format(F.col("start"), "yyyy-MM-dd").alias("day"), "event_type", "n")


@query("WITH d AS (SELECT date_trunc('day', ts) AS d, event_type, count(*) AS n FROM events GROUP BY ALL) SELECT strftime(d - to_days(k::INT), '%Y-%m-%d') AS day, event_type, sum(n)::BIGINT AS n FROM d, range(7) q(k) GROUP BY d - to_days(k::INT), event_type HAVING d - to_days(k::INT) + INTERVAL 7 DAY <= (SELECT max(ts) FROM events)")
def stream_chained(spark, sf):
    """Days summed into sliding weeks, one stateful step after the other; weeks that the watermark has passed."""
    out = continuous.run_to_table(continuous.weeks_of_days(continuous.events_stream(spark, sf)), "append")
    return out.select(F.date_format("start", "yyyy-MM-dd").alias("day"), "event_type", "n")


@query("WITH a AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w >= INTERVAL 6 HOUR OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), b AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts, new) AS s FROM a) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M') AS start, count(*) AS n FROM b GROUP BY user_id, s")
def stream_session(spark, sf):
    out = continuous.run_to_table(continuous.sessions(continuous.events_stream(spark, sf)), "complete")
    return out.select("user_id", F.date_format("start", "yyyy-MM-dd HH:mm").alias("start"), "n")


@query("SELECT count(*) AS n FROM (SELECT DISTINCT event_id FROM events)")
def stream_dedup(spark, sf):
    out = continuous.run_to_table(continuous.once_each(continuous.events_stream(spark, sf)), "append")
    return out.agg(F.count("*").alias("n"))


@query("SELECT count(*) AS closed, round(sum(v), 3) AS total FROM (SELECT user_id, date_trunc('day', ts) AS d, sum(value) AS v FROM events GROUP BY ALL) WHERE d + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)")
def stream_late(spark, sf):
    """Ten old tuples that come after the watermark has passed them: none of them changes a closed tick."""
    tuples = table(spark, sf, "events").select(F.col("user_id").alias("series_id"), F.col("ts").cast("timestamp").alias("ts"), "value")
    path = continuous.folder(spark, "late")
    tuples.coalesce(1).write.parquet(path)
    for part in (tuples.orderBy(F.desc("ts")).limit(10), tuples.orderBy("ts").limit(10)):
        part.coalesce(1).write.mode("append").parquet(path)
    stream = spark.readStream.schema(continuous.TUPLES).option("maxFilesPerTrigger", 1).parquet(path)
    return continuous.run_to_table(continuous.closed_ticks(stream, "1 hour"), "append").agg(F.count("*").alias("closed"), F.round(F.sum("value"), 3).alias("total"))


@query("SELECT c.event_id AS click, p.event_id AS purchase FROM events c JOIN events p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.ts >= c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR")
def stream_join(spark, sf):
    """Two streams over the same events, joined within an hour."""
    return continuous.run_to_table(continuous.clicks_before_purchases(continuous.events_stream(spark, sf), continuous.events_stream(spark, sf)), "append")


@query(f"""WITH {USER_DAY}, e AS (SELECT id, tick, row_number() OVER (PARTITION BY id ORDER BY tick) AS n FROM g), o AS (SELECT id, v, row_number() OVER (PARTITION BY id ORDER BY tick) AS n FROM g)
SELECT strftime(e.tick, '%Y-%m-%d') AS day, e.id AS series_id, round(sum(o.v), 4) AS total FROM e JOIN o ON e.id = o.id AND o.n BETWEEN e.n - {H - 1} AND e.n WHERE e.n >= {H} GROUP BY ALL""")
def stream_stateful_windows(spark, sf):
    """Windows kept as state, h numbers a series, over a stream of dense ticks."""
    dense = series.densify(workloads.user_day(spark, sf)).select("tick", "series_id", "value")
    path = continuous.folder(spark, "ticks")
    dense.write.parquet(path)
    kept = continuous.run_to_table(continuous.stateful_windows(spark.readStream.schema(dense.schema).parquet(path), H), "append")
    return kept.select(day().alias("day"), "series_id", F.round(F.aggregate("w", F.lit(0.0), lambda a, x: a + x), 4).alias("total"))
