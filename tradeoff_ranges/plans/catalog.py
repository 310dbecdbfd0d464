"""Every method, variant, baseline and measure as a query on the given tables.

G1: price against days to shipping, by month of order. G2: value against k, by day."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window

from ..functions import udx
from ..model import Bounds, positions, with_positions
from ..operators import baselines as bl
from ..operators import candidates as ca
from ..operators import distance as di
from ..operators import dp
from ..operators import explore as ex
from ..operators import frontier as fr
from ..operators import loss as lo
from ..operators import measures as me
from ..sources import files
from ..sources import grids as sources
from ..storage import new_path, saved
from ..streaming import upkeep
from . import oracles as o
from .workloads import WORKLOADS

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
DAY = "yyyy-MM-dd"


def query(sql: str | None = None, name: str | None = None):
    def add(f):
        key = name or f.__name__
        QUERIES[key] = f
        if sql:
            ORACLES[key] = sql
        return f

    return add


@dataclass
class Case:
    grids: DataFrame  # ds, t, x, y
    frontiers: DataFrame  # ds, t, x, y, pos: written once, read by every step
    bounds: Bounds
    n: int

    @property
    def spark(self) -> SparkSession:
        return self.grids.sparkSession

    def matrix(self):
        f = lo.local_frontiers(self.frontiers, self.bounds)
        return lo.matrix(self.spark, f)[0]


def case(grids: DataFrame) -> Case:
    grids = saved(grids, "grids")
    frontiers = saved(with_positions(fr.frontier(grids)), "frontiers")
    return Case(grids, frontiers, Bounds.of(grids), int(frontiers.agg(F.max("pos")).first()[0] or 0))


def months(spark: SparkSession, sf_dir: str) -> Case:
    return case(sources.price_duration(spark, sf_dir))


def days(spark: SparkSession, sf_dir: str) -> Case:
    return case(sources.price_distance(spark, sf_dir))


def solution(spark: SparkSession, b: int, total: int, cuts: list[int]) -> DataFrame:
    return spark.createDataFrame([(b, total, ",".join(map(str, cuts)))], "b int, total_loss long, cuts string")


def _t(df: DataFrame) -> DataFrame:
    return df.withColumn("t", F.date_format("t", DAY))


def entry(spark: SparkSession) -> DataFrame:
    c = months(spark, "/root/testdata/sf0.001")
    s = dp.optimal_ranges(c.matrix(), 5, prune="floor")
    return me.range_losses(c.frontiers, s.cuts(), c.bounds)


G1, G2 = o.g1(), o.G2
B1, B2 = o.base(G1), o.base(G2)
T = "strftime(t, '%Y-%m-%d') AS t"

# Sources -----------------------------------------------------------------------------


@query(f"WITH {G1} SELECT {T}, x, y FROM g")
def grid_months(spark, sf_dir):
    return _t(sources.price_duration(spark, sf_dir)).select("t", "x", "y")


@query(
    f"SELECT DISTINCT br.r_name || '>' || sr.r_name AS ds, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS t, CAST({o.LAG} AS BIGINT) AS x, CAST(round(l_extendedprice * 100) AS BIGINT) AS y FROM {o.SOLD} "
    f"JOIN customer ON o_custkey = c_custkey JOIN nation AS bn ON c_nationkey = bn.n_nationkey JOIN region AS br ON bn.n_regionkey = br.r_regionkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation AS sn ON s_nationkey = sn.n_nationkey JOIN region AS sr ON sn.n_regionkey = sr.r_regionkey WHERE {o.LAG} >= 0"
)
def grid_star_join(spark, sf_dir):
    return _t(sources.price_duration_by_pair(spark, sf_dir)).select("ds", "t", "x", "y")


@query(f"WITH {G2} SELECT {T}, x, y FROM g")
def event_grid(spark, sf_dir):
    return _t(sources.price_distance(spark, sf_dir)).select("t", "x", "y")


@query(f"WITH {G1} SELECT {T}, x, y FROM g WHERE x <= 365 AND y < 500000 AND t >= TIMESTAMP '1996-01-01'")
def goal_filter(spark, sf_dir):
    return _t(sources.price_duration(spark, sf_dir).where("x <= 365 and y < 500000 and t >= timestamp'1996-01-01'")).select("t", "x", "y")


@query(f"SELECT DISTINCT strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS t, CAST(round(l_extendedprice * 100) AS BIGINT) AS x, CAST(-round(l_quantity) AS BIGINT) AS y FROM {o.SOLD}")
def axis_project(spark, sf_dir):
    from ..model import Axis, project

    sold = sources.table(spark, sf_dir, "lineitem").join(sources.table(spark, sf_dir, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    return _t(project(sold, F.date_trunc("month", "o_orderdate"), Axis(F.col("l_extendedprice"), scale=100), Axis(F.col("l_quantity"), maximise=True))).select("t", "x", "y")


def _scan(form: str):
    def run(spark, sf_dir):
        path = new_path(spark, form)
        files.write_grids(sources.price_distance(spark, sf_dir).withColumn("t", F.col("t").cast("timestamp")), path, form, by_ds=form == "parquet")
        return _t(files.read_grids(spark, path, form)).select("ds", "t", "x", "y")

    return run


for _form in files.FORMATS:
    query(f"WITH {G2} SELECT 'all' AS ds, {T}, x, y FROM g", f"scan_{_form}")(_scan(_form))

STATS = "count(*) AS n, count(DISTINCT x) AS n_x, round(avg(y), 4) AS avg_y, min(x) AS min_x, max(y) AS max_y"


@query(f"WITH {G1} SELECT {T}, {STATS} FROM g GROUP BY g.t")
def grid_stats(spark, sf_dir):
    return _t(sources.price_duration(spark, sf_dir)).groupBy("t").agg(F.count("*").alias("n"), F.countDistinct("x").alias("n_x"), F.round(F.avg("y"), 4).alias("avg_y"), F.min("x").alias("min_x"), F.max("y").alias("max_y"))


def _subtotals(how: str):
    def run(spark, sf_dir):
        g = sources.price_distance(spark, sf_dir, pooled=False).select("ds", F.date_format("t", DAY).alias("t"), "x")
        if how == "sets":
            g.createOrReplaceTempView("tradeoff_grid_view")
            return spark.sql("select ds, t, count(*) as n, min(x) as best_x, cast(grouping_id(ds, t) as int) as level from tradeoff_grid_view group by grouping sets ((ds, t), (t), ())")
        return getattr(g, how)("ds", "t").agg(F.count("*").alias("n"), F.min("x").alias("best_x"), F.grouping_id().cast("int").alias("level"))

    return run


EVENTS = "SELECT DISTINCT event_type AS ds, strftime(date_trunc('day', ts), '%Y-%m-%d') AS t, CAST(round(value * 100) AS BIGINT) AS x, regexp_extract(props, '\"k\": *([0-9]+)', 1) AS y FROM events WHERE value IS NOT NULL"
for _how, _sql in (("rollup", "ROLLUP (ds, t)"), ("cube", "CUBE (ds, t)"), ("sets", "GROUPING SETS ((ds, t), (t), ())")):
    query(f"SELECT ds, t, count(*) AS n, min(x) AS best_x, CAST(grouping(ds, t) AS INTEGER) AS level FROM ({EVENTS}) GROUP BY {_sql}", f"grid_{_how}")(_subtotals(_how))

# Frontiers ---------------------------------------------------------------------------

FRONTIER_SQL = f"{B1} SELECT {T}, x, y FROM f"
WINDOW_SQL = f"WITH {G1}, a AS (SELECT t, x, min(y) AS y FROM g GROUP BY t, x), b AS (SELECT *, {o.low('t')} AS pm FROM a) SELECT {T}, x, y FROM b WHERE pm IS NULL OR y < pm"


@query(FRONTIER_SQL)
def frontier_window(spark, sf_dir):
    return _t(fr.frontier(sources.price_duration(spark, sf_dir))).select("t", "x", "y")


@query(FRONTIER_SQL)
def frontier_local_salted(spark, sf_dir):
    return _t(fr.frontier(sources.price_duration(spark, sf_dir), local=True, salts=4)).select("t", "x", "y")


@query(WINDOW_SQL)
def frontier_antijoin(spark, sf_dir):
    return _t(fr.frontier_antijoin(sources.price_duration(spark, sf_dir))).select("t", "x", "y")


@query(f"WITH {G1} SELECT {T}, x, y FROM g WHERE EXISTS (SELECT 1 FROM g AS q WHERE q.t = g.t AND q.x <= g.x AND q.y <= g.y AND (q.x < g.x OR q.y < g.y))")
def redundant_semi(spark, sf_dir):
    return _t(fr.redundant(sources.price_duration(spark, sf_dir))).select("t", "x", "y")


@query(f"{B1}, {o.covers('c', 'f', 'pos')} SELECT pos, CAST(n_pts AS INTEGER) AS n_pts, cover, xmin, ymin, x, y FROM c JOIN (SELECT pos, x, y FROM f) USING (pos)")
def frontier_packed(spark, sf_dir):
    c = months(spark, sf_dir)
    packed = fr.pack(c.frontiers, c.bounds, ["pos"])
    return packed.select("pos", "n_pts", "cover", "xmin", "ymin", F.inline("pts"))


@query(FRONTIER_SQL)
def frontier_udaf(spark, sf_dir):
    g = sources.price_duration(spark, sf_dir)
    return _t(g.groupBy("t").agg(udx.frontier_agg("x", "y").alias("pts")).select("t", F.inline("pts")))


@query(f"{B1} SELECT a.pos, NOT EXISTS (SELECT 1 FROM f AS q WHERE q.pos = a.pos + 1 AND NOT EXISTS (SELECT 1 FROM f AS s WHERE s.pos = a.pos AND s.x <= q.x AND s.y <= q.y)) AS covers_next FROM p AS a WHERE a.pos < (SELECT max(pos) FROM p)")
def covers_pairs(spark, sf_dir):
    c = months(spark, sf_dir)
    packed = fr.pack(c.frontiers, c.bounds, ["pos"]).select("pos", "pts")
    following = packed.select((F.col("pos") - 1).alias("pos"), F.col("pts").alias("nxt"))
    return packed.join(following, "pos").select("pos", fr.covers("pts", "nxt").alias("covers_next"))


QUARTER_SQL = f"WITH {G1}, a AS (SELECT date_trunc('quarter', t) AS t, x, min(y) AS y FROM g GROUP BY 1, 2), b AS (SELECT *, {o.low('t')} AS pm FROM a) SELECT {T}, x, y FROM b WHERE pm IS NULL OR y < pm"


def _quarters(df):
    return df.withColumn("t", F.date_trunc("quarter", "t"))


@query(QUARTER_SQL)
def merge_frontiers_quarter(spark, sf_dir):
    return _t(fr.merge_frontiers(_quarters(fr.frontier(sources.price_duration(spark, sf_dir))), ["ds", "t"])).select("t", "x", "y")


@query(QUARTER_SQL)
def merge_naive_quarter(spark, sf_dir):
    return _t(fr.merge_naive(_quarters(sources.price_duration(spark, sf_dir)), ["ds", "t"])).select("t", "x", "y")


@query(QUARTER_SQL)
def merge_tree_quarter(spark, sf_dir):
    leaf = sources.price_duration(spark, sf_dir, "day").withColumn("month", F.date_trunc("month", "t")).withColumn("quarter", F.date_trunc("quarter", "t"))
    return fr.merge_tree(leaf, [["quarter", "month", "t"], ["quarter", "month"], ["quarter"]]).select(F.date_format("quarter", DAY).alias("t"), "x", "y")


@query(f"{B1} SELECT a.pos, count(*) AS n_kept FROM f AS a JOIN f AS b ON b.pos = a.pos + 1 AND a.x = b.x GROUP BY a.pos")
def frontier_intersect(spark, sf_dir):
    """Durations that stay on the frontier from one month to the next."""
    f = months(spark, sf_dir).frontiers.select("pos", "x")
    return f.intersect(f.select((F.col("pos") - 1).alias("pos"), "x")).groupBy("pos").agg(F.count("*").alias("n_kept"))


@query(f"WITH {G2} SELECT {T}, count(*) AS n, count(DISTINCT y) AS n_y, round(avg(x), 4) AS mean_x, round(stddev_samp(x), 4) AS sd_x, round(quantile_cont(x, 0.5), 4) AS median_x, round(corr(x, y), 6) AS r FROM g GROUP BY t")
def grid_statistics(spark, sf_dir):
    """Statistics of each day's outcomes."""
    g = sources.price_distance(spark, sf_dir)
    stats = g.groupBy("t").agg(F.count("*").alias("n"), F.countDistinct("y").alias("n_y"), F.round(F.avg("x"), 4).alias("mean_x"), F.round(F.stddev_samp("x"), 4).alias("sd_x"), F.round(F.percentile("x", 0.5), 4).alias("median_x"), F.round(F.corr("x", "y"), 6).alias("r"))
    return _t(stats)


@query()
def grid_sketches(spark, sf_dir):
    """Approximate counts and quantiles of each day's outcomes, by mergeable sketches."""
    g = sources.price_distance(spark, sf_dir)
    return _t(g.groupBy("t").agg(F.approx_count_distinct("x", 0.01).alias("n_x"), F.percentile_approx("x", [0.25, 0.5, 0.75], 10_000).alias("quartiles_x")))


@query(f"{B1} SELECT a.pos, a.x, a.y FROM f AS a WHERE NOT EXISTS (SELECT 1 FROM f AS b WHERE b.pos = a.pos + 1 AND a.x = b.x AND a.y = b.y)")
def frontier_except(spark, sf_dir):
    f = months(spark, sf_dir).frontiers.select("pos", "x", "y")
    return f.exceptAll(f.select((F.col("pos") - 1).alias("pos"), "x", "y"))


# Distances ---------------------------------------------------------------------------


@query(f"{B1}, {o.covers('c', 'f', 'pos')} SELECT pos, cover, CAST(sum(cover) OVER (ORDER BY pos) AS BIGINT) AS prefix FROM c")
def prefix_cover(spark, sf_dir):
    c = months(spark, sf_dir)
    return di.cover_area(c.frontiers, c.bounds, ["pos"]).select("pos", "cover", F.sum("cover").over(Window.orderBy("pos")).alias("prefix"))


@query(f"{B1}, {o.DIST_ADJ} SELECT pos, dist FROM adj")
def adjacent_distance(spark, sf_dir):
    c = months(spark, sf_dir)
    return di.adjacent_distance(c.frontiers, c.bounds).select("pos", "dist")


def _neighbours(c: Case):
    f = c.frontiers.select("pos", "x", "y")
    return f.where(F.col("pos") < c.n), f.where("pos > 1").select((F.col("pos") - 1).alias("pos"), "x", "y")


@query(f"{B1}, pair AS (SELECT pos, x, y FROM f WHERE pos < (SELECT max(pos) FROM p) UNION ALL SELECT pos - 1, x, y FROM f WHERE pos > 1), {o.covers('mc', 'pair', 'pos')}, {o.covers('oc', 'f', 'pos')} SELECT mc.pos, 2 * mc.cover - a.cover - b.cover AS dist FROM mc JOIN oc AS a ON a.pos = mc.pos JOIN oc AS b ON b.pos = mc.pos + 1")
def distance_sweep(spark, sf_dir):
    c = months(spark, sf_dir)
    return di.distance_sweep(*_neighbours(c), c.bounds, ["pos"])


@query(f"{B2}, {o.DIST_ADJ} SELECT pos, dist FROM adj")
def distance_raster(spark, sf_dir):
    c = days(spark, sf_dir)
    return di.distance_raster(*_neighbours(c), c.bounds, ["pos"])


@query(f"{B1}, {o.DIST_ADJ} SELECT pos, dist FROM adj")
def distance_udf(spark, sf_dir):
    c = months(spark, sf_dir)
    packed = fr.pack(c.frontiers, c.bounds, ["pos"]).select("pos", "pts")
    following = packed.select((F.col("pos") - 1).alias("pos"), F.col("pts").alias("nxt"))
    return packed.join(following, "pos").select("pos", udx.frontier_distance_udf("pts", "nxt", F.lit(c.bounds.x), F.lit(c.bounds.y)).alias("dist"))


@query(f"{B1}, probe AS (SELECT pos, unnest([0, 10, 100, 1000]) AS at_x FROM p) SELECT probe.pos, CAST(at_x AS BIGINT) AS at_x, coalesce((SELECT min(y) FROM f WHERE f.pos = probe.pos AND f.x <= at_x), -1) AS height FROM probe")
def height_asof(spark, sf_dir):
    f = months(spark, sf_dir).frontiers.select("pos", "x", "y")
    probes = f.select("pos").distinct().select("pos", F.explode(F.array(*[F.lit(v).cast("long") for v in (0, 10, 100, 1000)])).alias("x"), F.lit(None).cast("long").alias("y"), F.lit(1).alias("probe"))
    both = f.withColumn("probe", F.lit(0)).unionByName(probes)
    held = F.last("y", ignorenulls=True).over(Window.partitionBy("pos").orderBy("x", "probe").rowsBetween(Window.unboundedPreceding, 0))
    return both.withColumn("height", held).where("probe = 1").select("pos", F.col("x").alias("at_x"), F.coalesce("height", F.lit(-1).cast("long")).alias("height"))


@query(f"{B1}, {o.covers('c', 'f', 'pos')}, bd2 AS (SELECT bx + 7 AS bx, by_ + 11 AS by_ FROM bd), n AS (SELECT pos, CAST(sum((bx - x) * (coalesce(pm, by_) - y)) AS BIGINT) AS cover FROM c_f, bd2 GROUP BY pos) SELECT pos, cover FROM n")
def rebased_cover(spark, sf_dir):
    from ..model import rebase_cover

    c = months(spark, sf_dir)
    new = Bounds(c.bounds.x + 7, c.bounds.y + 11)
    return di.cover_area(c.frontiers, c.bounds, ["pos"]).select("pos", rebase_cover(F.col("cover"), F.col("xmin"), F.col("ymin"), c.bounds, new).alias("cover"))


# Losses ------------------------------------------------------------------------------

MATRIX2 = f"{B2}, {o.MATRIX} SELECT j, i, loss FROM L"
MATRIX1 = f"{B1}, {o.MATRIX} SELECT j, i, loss FROM L"


@query(f"{B2}, {o.MATRIX} SELECT j, i, n_members, cover, loss FROM L")
def loss_matrix_naive(spark, sf_dir):
    c = days(spark, sf_dir)
    return lo.loss_matrix_naive(c.frontiers, c.bounds)


def _columns(c: Case, **how):
    return lo.long_form(lo.loss_columns(c.spark, lo.local_frontiers(c.frontiers, c.bounds), **how))


@query(MATRIX2)
def loss_matrix_shift(spark, sf_dir):
    return _columns(days(spark, sf_dir), kernel="merging", recursion="shift")


@query(MATRIX1)
def loss_matrix_cover(spark, sf_dir):
    return _columns(months(spark, sf_dir), kernel="merging")


@query(MATRIX1)
def loss_matrix_carried(spark, sf_dir):
    return _columns(months(spark, sf_dir))


@query(MATRIX1)
def loss_matrix_rebased(spark, sf_dir):
    """The matrix under smaller bounds, brought to those of all outcomes without a merge."""
    c = months(spark, sf_dir)
    tight = lo.local_frontiers(c.frontiers, Bounds.of(c.frontiers))
    L, _ = lo.rebased(lo.matrix(c.spark, tight)[0], tight, c.bounds)
    return spark.createDataFrame([(j + 1, i + 1, int(L[j, i])) for i in range(len(L)) for j in range(i + 1)], "j long, i long, loss long")


@query(MATRIX1)
def loss_matrix_heights(spark, sf_dir):
    return _columns(months(spark, sf_dir), kernel="heights")


@query(f"{B2}, {o.MATRIX} SELECT j, i, loss FROM L WHERE i - j <= 4")
def range_loss_direct(spark, sf_dir):
    c = days(spark, sf_dir)
    return lo.range_loss_direct(c.frontiers, c.bounds, lo.ranges(c.frontiers).where("i - j <= 4"))


@query(f"{B2}, {o.MATRIX} SELECT j, i, round(loss / n_members, 6) AS loss FROM L WHERE i - j <= 4")
def loss_mean(spark, sf_dir):
    c = days(spark, sf_dir)
    found = lo.range_loss_direct(c.frontiers, c.bounds, lo.ranges(c.frontiers).where("i - j <= 4"), "mean")
    return found.select("j", "i", F.round("loss", 6).alias("loss"))


@query(f"{B2}, {o.MATRIX} SELECT j, i, loss FROM L")
def range_loss_direct_whole(spark, sf_dir):
    """Every range, by definition."""
    c = days(spark, sf_dir)
    return lo.range_loss_direct(c.frontiers, c.bounds, lo.ranges(c.frontiers))


@query(f"{B2}, {o.MATRIX} SELECT j, i, round(loss / n_members, 6) AS loss FROM L")
def loss_mean_whole(spark, sf_dir):
    c = days(spark, sf_dir)
    found = lo.range_loss_direct(c.frontiers, c.bounds, lo.ranges(c.frontiers), "mean")
    return found.select("j", "i", F.round("loss", 6).alias("loss"))


@query(f"{B2}, {o.MATRIX} SELECT count(*) AS n_triples, CAST(count(*) FILTER (WHERE a.loss + b.loss > w.loss) AS BIGINT) AS n_violations FROM L AS a JOIN L AS b ON b.j = a.i + 1 JOIN L AS w ON w.j = a.j AND w.i = b.i")
def superadditive_check(spark, sf_dir):
    c = days(spark, sf_dir)
    return lo.check_superadditive(saved(lo.loss_columns(spark, lo.local_frontiers(c.frontiers, c.bounds)), "columns"))


# Optimal ranges ----------------------------------------------------------------------


def _optimal(make: Callable, b: int, **how):
    def run(spark, sf_dir):
        s = dp.optimal_ranges(make(spark, sf_dir).matrix(), b, **how)
        return solution(spark, b, s.total(), s.cuts())

    return run


BRUTE = f"{B1}, {o.MATRIX} SELECT CAST(3 AS INTEGER) AS b, CAST(a.loss + b.loss + c.loss AS BIGINT) AS total_loss, a.i || ',' || b.i || ',' || c.i AS cuts FROM L AS a JOIN L AS b ON a.j = 1 AND b.j = a.i + 1 JOIN L AS c ON c.j = b.i + 1 AND c.i = (SELECT max(pos) FROM p) ORDER BY a.loss + b.loss + c.loss, b.i DESC, a.i DESC LIMIT 1"
query(BRUTE, "optimal_b3")(_optimal(months, 3))
query(o.optimum(G1, 5), "optimal_b5")(_optimal(months, 5))
query(o.optimum(G1, 5), "optimal_b5_atmost")(_optimal(months, 5, exact=False))
query(o.optimum(G1, 5), "optimal_seed")(_optimal(months, 5, prune="seed"))
query(o.optimum(G1, 5), "optimal_floor")(_optimal(months, 5, prune="floor"))
query(o.optimum(G1, 5), "optimal_blocks")(_optimal(months, 5, prune="blocks"))


@query(o.optimum(G1, 3))
def brute_force_b3(spark, sf_dir):
    total, cuts = dp.brute_force(months(spark, sf_dir).matrix(), 3)
    return solution(spark, 3, total, cuts)


@query(o.optimum(G1, 5))
def optimal_layers(spark, sf_dir):
    c = months(spark, sf_dir)
    columns = saved(lo.loss_columns(spark, lo.local_frontiers(c.frontiers, c.bounds)), "columns")
    s = dp.optimal_ranges_layers(columns, c.n, 5, prune="floor")
    return solution(spark, 5, s.total(), s.cuts())


@query(f"{B1}, {o.MATRIX} SELECT j, i, loss FROM L WHERE i >= 40")
def loss_columns_stored(spark, sf_dir):
    c = months(spark, sf_dir)
    path = new_path(spark, "blocks")
    files.write_columns(lo.loss_columns(spark, lo.local_frontiers(c.frontiers, c.bounds)), path, 16)
    return lo.long_form(files.read_columns(spark, path, 40, 16))


@query(f"{B1}, {o.MATRIX} SELECT CAST(1 AS BIGINT) AS b, CAST(loss AS BIGINT) AS total_loss FROM L WHERE j = 1 AND i = (SELECT max(pos) FROM p) UNION ALL SELECT max(pos), 0 FROM p")
def extreme_ranges(spark, sf_dir):
    """Everything merged, and nothing merged."""
    c = months(spark, sf_dir)
    L = c.matrix()
    return spark.createDataFrame([(b, dp.optimal_ranges(L, b, prune="seed").total()) for b in (1, c.n)], "b long, total_loss long")


@query()
def suggested_m(spark, sf_dir):
    """The least number of candidates whose measured ratio reaches a target."""
    c = months(spark, sf_dir)
    L, rows = c.matrix(), []
    best = dp.optimal_ranges(L, 10).total()
    curve = [(m / c.n, me.approximation_ratio(best, ca.approx_ranges(c.frontiers, c.bounds, 10, m, c.n, mode="matrix", L=L).total())) for m in (10, 20, 40, c.n)]
    for target in (0.8, 0.9, 0.99):
        rows.append((target, ca.suggest_m(c.n, curve, target)))
    return spark.createDataFrame(rows, "target double, m int")


@query(f"{B2}, {o.MATRIX}, {o.layers(2)} SELECT i, CAST(cost AS BIGINT) AS cost, CAST(string_split(cuts, ',')[1] AS BIGINT) AS prev FROM q2")
def optimal_layer_join(spark, sf_dir):
    c = days(spark, sf_dir)
    L = saved(_columns(c), "matrix")
    return dp.layer_join(L.where("j = 1").select("i", F.col("loss").alias("cost")), L)


def _online(amortise: bool):
    def run(spark, sf_dir):
        c = days(spark, sf_dir)
        s = dp.optimal_ranges_online(spark, lo.local_frontiers(c.frontiers, c.bounds), 3, amortise)
        return solution(spark, 3, s.total(), s.cuts())

    return run


query(o.optimum(G2, 3), "optimal_online")(_online(True))
query(o.optimum(G2, 3), "optimal_online_scratch")(_online(False))

MEAN_LAYERS = o.layers(3, "LM")


@query(f"{B2}, {o.MATRIX}, LM AS (SELECT j, i, loss / n_members AS loss FROM L), {MEAN_LAYERS} SELECT CAST(3 AS INTEGER) AS b, round(cost, 4) AS total_loss FROM q3 WHERE i = (SELECT max(pos) FROM p)")
def optimal_mean_b3(spark, sf_dir):
    s = dp.optimal_ranges(dp.mean_matrix(days(spark, sf_dir).matrix()), 3, loss="mean")
    return spark.createDataFrame([(3, round(s.total(), 4))], "b int, total_loss double")


# Heuristic ---------------------------------------------------------------------------

APPROX = f"{B1}, {o.MATRIX}, {o.cand(12)}, LC AS (SELECT j, i, loss FROM L WHERE i IN (SELECT pos FROM ca) AND (j = 1 OR j - 1 IN (SELECT pos FROM ca))), {o.layers(5, 'LC')} SELECT CAST(5 AS INTEGER) AS b, CAST(cost AS BIGINT) AS total_loss, cuts FROM q5 WHERE i = (SELECT max(pos) FROM p)"


@query(f"{B1}, {o.cand(12)} SELECT CAST(row_number() OVER (ORDER BY pos) AS INTEGER) AS cand_idx, pos, coalesce(dist, -1) AS dist FROM ca")
def candidate_cuts(spark, sf_dir):
    c = months(spark, sf_dir)
    return ca.ranked_candidates(c.frontiers, c.bounds, 12, c.n).select("cand_idx", "pos", F.coalesce("dist", F.lit(-1).cast("long")).alias("dist"))


def _approx(mode: str):
    def run(spark, sf_dir):
        c = months(spark, sf_dir)
        s = ca.approx_ranges(c.frontiers, c.bounds, 5, 12, c.n, mode=mode, L=c.matrix() if mode == "matrix" else None)
        return solution(spark, 5, s.total(), s.extra["cuts"])

    return run


query(APPROX, "approx_b5_m12")(_approx("segments"))
query(APPROX, "approx_running")(_approx("running"))
query(APPROX, "approx_matrix")(_approx("matrix"))

# Exploration -------------------------------------------------------------------------


@query(o.optimum(G1, 5))
def extend_past_bounds(spark, sf_dir):
    """The kept state knows the bounds of its own outcomes only; those that come later and all
    the rest of the grids enlarge them."""
    c = months(spark, sf_dir)
    known = c.frontiers.where(F.col("pos") <= c.n - 5)
    state = ex.extend_domain(ex.build(known, Bounds.of(known), 5), c.frontiers)
    state = ex.enlarge(state, c.bounds)
    return solution(spark, 5, state.solution.total(), state.solution.cuts())


@query(o.optimum(G1, 5))
def extend_domain(spark, sf_dir):
    c = months(spark, sf_dir)
    state = ex.build(c.frontiers.where(F.col("pos") <= c.n - 5), c.bounds, 5)
    s = ex.extend_domain(state, c.frontiers).solution
    return solution(spark, 5, s.total(), s.cuts())


def _other_b(first: int, then: int):
    def run(spark, sf_dir):
        c = months(spark, sf_dir)
        s = ex.set_ranges(ex.build(c.frontiers, c.bounds, first), then).solution
        return solution(spark, then, s.total(), s.cuts())

    return run


query(o.optimum(G1, 3), "fewer_ranges")(_other_b(5, 3))
query(o.optimum(G1, 6), "more_ranges")(_other_b(4, 6))

DRILL = f"{B1}, {o.MATRIX}, {o.layers(3)}, {o.of_cuts('SELECT cuts FROM q3 WHERE i = (SELECT max(pos) FROM p)')}, one AS (SELECT lo_pos, hi_pos FROM rg WHERE range_id = 1) SELECT CAST(2 AS INTEGER) AS b, CAST(a.loss + b.loss AS BIGINT) AS total_loss, a.i || ',' || b.i AS cuts FROM one JOIN L AS a ON a.j = lo_pos JOIN L AS b ON b.j = a.i + 1 AND b.i = hi_pos ORDER BY a.loss + b.loss, a.i DESC LIMIT 1"


@query(DRILL)
def drill_down(spark, sf_dir):
    c = months(spark, sf_dir)
    s, cuts = ex.drill_down(ex.build(c.frontiers, c.bounds, 3), 1, 2)
    return solution(spark, 2, s.total(), cuts)


@query(o.optimum(G1, 5))
def refresh_loss(spark, sf_dir):
    c = months(spark, sf_dir)
    late = c.frontiers.where("pos >= 70").groupBy("pos").agg(F.max("x").alias("x"), F.max_by("y", "x").alias("y"))
    before = c.frontiers.select("pos", "x", "y").where("pos < 70").unionByName(late)
    state = ex.refresh_loss(ex.build(before, c.bounds, 5), c.frontiers, list(range(70, c.n + 1)))
    return solution(spark, 5, state.solution.total(), state.solution.cuts())


# Results and measures ----------------------------------------------------------------

CUTS5 = "SELECT cuts FROM q5 WHERE i = (SELECT max(pos) FROM p)"
RANGES5 = f"{B1}, {o.MATRIX}, {o.layers(5)}, {o.of_cuts(CUTS5)}"


def _best(spark, sf_dir, b: int = 5):
    c = months(spark, sf_dir)
    return c, dp.optimal_ranges(c.matrix(), b, prune="floor").cuts()


@query(f"{RANGES5}, {o.loss_of_ranges()} SELECT range_id, lo_pos, hi_pos, n_members, loss FROM rl")
def range_table(spark, sf_dir):
    c, cuts = _best(spark, sf_dir)
    return me.range_losses(c.frontiers, cuts, c.bounds)


@query(f"{RANGES5}, {o.loss_of_ranges()} SELECT CAST(sum(loss) AS BIGINT) AS total_loss FROM rl")
def total_loss(spark, sf_dir):
    c, cuts = _best(spark, sf_dir)
    return me.total_loss(c.frontiers, cuts, c.bounds)


@query(f"{RANGES5} SELECT range_id, pos, count(*) AS n_pts FROM rg JOIN f ON pos BETWEEN lo_pos AND hi_pos GROUP BY range_id, pos")
def range_member_join(spark, sf_dir):
    c, cuts = _best(spark, sf_dir)
    return me.members(c.frontiers, cuts).groupBy("range_id", "pos").agg(F.count("*").alias("n_pts"))


@query(f"{RANGES5}, {o.loss_of_ranges()} SELECT range_id, x, y FROM rc_f")
def representatives(spark, sf_dir):
    c, cuts = _best(spark, sf_dir)
    return me.representatives(c.frontiers, cuts)


@query(f"{RANGES5}, {o.loss_of_ranges()} SELECT range_id, cover - 1 AS g, CAST(row_number() OVER (ORDER BY cover DESC, range_id) AS INTEGER) AS rank FROM rc")
def interest_rank(spark, sf_dir):
    c, cuts = _best(spark, sf_dir)
    return me.rank_ranges(c.frontiers, cuts, c.bounds)


@query(f"{B1}, {o.covers('c', 'f', 'pos')} SELECT pos, cover AS g FROM c ORDER BY cover DESC, pos LIMIT 10")
def top_ranges(spark, sf_dir):
    c = months(spark, sf_dir)
    return me.interest(c.frontiers, c.bounds, ["pos"], "area").orderBy(F.desc("g"), "pos").limit(10)


@query(f"{B1}, {o.MATRIX}, {o.layers(5)}, {o.distortion(CUTS5)}")
def distortion(spark, sf_dir):
    c, cuts = _best(spark, sf_dir)
    return me.distortion(c.frontiers, cuts, c.bounds)


@query(f"{B1}, {o.distortion(o.uniform(5))}")
def distortion_uniform(spark, sf_dir):
    c = months(spark, sf_dir)
    return me.distortion(c.frontiers, bl.uniform_cuts(c.n, 5), c.bounds)


@query(APPROX.replace("SELECT CAST(5 AS INTEGER) AS b, CAST(cost AS BIGINT) AS total_loss, cuts FROM q5", f", {o.layers(5).replace('q', 'z')} SELECT round((SELECT cost FROM z5 WHERE i = (SELECT max(pos) FROM p)) / cost, 6) AS epsilon FROM q5").replace(")  ,", "),").replace(") ,", "),"))
def approx_ratio(spark, sf_dir):
    c = months(spark, sf_dir)
    best = dp.optimal_ranges(c.matrix(), 5).total()
    s = ca.approx_ranges(c.frontiers, c.bounds, 5, 12, c.n)
    return spark.createDataFrame([(round(me.approximation_ratio(best, s.total()), 6),)], "epsilon double")


@query(f"{B1} SELECT 'all' AS ds, (SELECT count(*) FROM p) AS n, round((SELECT count(*) FROM g) / (SELECT count(*) FROM p), 6) AS avg_grid, round((SELECT count(*) FROM f) / (SELECT count(*) FROM p), 6) AS avg_frontier")
def average_sizes(spark, sf_dir):
    c = months(spark, sf_dir)
    return me.sizes(c.grids, c.frontiers)


# Baselines ---------------------------------------------------------------------------


def _scored(c: Case, cuts: list[int]) -> DataFrame:
    return me.range_losses(c.frontiers, cuts, c.bounds)


SCORED = f"{o.loss_of_ranges()} SELECT range_id, lo_pos, hi_pos, n_members, loss FROM rl"
SERIES = "sv AS (SELECT pos, min(y) AS v FROM f GROUP BY pos)"


@query(f"{B1}, {o.of_cuts(o.uniform(8))}, {SCORED}")
def uniform_ranges(spark, sf_dir):
    c = months(spark, sf_dir)
    return _scored(c, bl.uniform_cuts(c.n, 8))


@query(f"{B1}, {SERIES}, jump AS (SELECT a.pos, abs(a.v - b.v) AS gap FROM sv AS a JOIN sv AS b ON b.pos = a.pos + 1 ORDER BY 2 DESC, 1 LIMIT 4), {o.of_cuts('SELECT string_agg(CAST(pos AS VARCHAR), chr(44) ORDER BY pos) FROM (SELECT pos FROM jump UNION ALL SELECT max(pos) FROM p)')}, {SCORED}")
def maxdiff_1d(spark, sf_dir):
    c = months(spark, sf_dir)
    return _scored(c, bl.maxdiff_cuts(bl.series(c.frontiers, "y"), 5, c.n))


VOPT = f"{B2}, {SERIES}, L AS (SELECT a.pos AS j, b.pos AS i, sum(s.v * s.v) - sum(s.v) * sum(s.v) / count(*) AS loss FROM sv AS a JOIN sv AS b ON a.pos <= b.pos JOIN sv AS s ON s.pos BETWEEN a.pos AND b.pos GROUP BY a.pos, b.pos), {o.layers(3)} SELECT round(cost, 4) AS squared_error FROM q3 WHERE i = (SELECT max(pos) FROM p)"


@query(VOPT)
def voptimal_1d(spark, sf_dir):
    c = days(spark, sf_dir)
    v = bl.series(c.frontiers, "y").orderBy("pos").select("v").toArrow().column(0).to_numpy()
    s = bl.voptimal_layers(v, 3)
    return spark.createDataFrame([(round(float(s.total()), 4),)], "squared_error double")


@query(f"{B1}, {o.cand(5)}, {o.of_cuts('SELECT string_agg(CAST(pos AS VARCHAR), chr(44) ORDER BY pos) FROM ca')}, {SCORED}")
def maxdiff_frontier(spark, sf_dir):
    c = months(spark, sf_dir)
    return _scored(c, bl.maxdiff_frontier_cuts(c.frontiers, c.bounds, 5, c.n))


@query()
def single_goal_ranges(spark, sf_dir):
    c = months(spark, sf_dir)
    rows = [_scored(c, bl.single_goal_cuts(c.frontiers, axis, 5)).withColumn("goal", F.lit(axis)) for axis in ("x", "y")]
    return rows[0].unionByName(rows[1])


@query(f"WITH {G2}, {o.POS} SELECT pos, CAST(least(floor(y * 10 / 100.0), 9) AS BIGINT) AS bucket, count(*) AS n FROM g JOIN p USING (t) GROUP BY 1, 2")
def hist_1d(spark, sf_dir):
    g = sources.price_distance(spark, sf_dir)
    return bl.histogram_1d(g.join(positions(g), ["ds", "t"]), "y", 10, 0, 100)


# Windows and streams -----------------------------------------------------------------


@query(f"WITH {o.g1('day')}, a AS (SELECT t, x, min(y) AS y FROM g GROUP BY t, x), b AS (SELECT *, {o.low('t')} AS pm FROM a) SELECT isodow(t) >= 6 AS weekend, count(DISTINCT t) AS n_days, count(*) AS n_pts, CAST(min(y) AS BIGINT) AS best_y FROM b WHERE pm IS NULL OR y < pm GROUP BY 1")
def weekend_profile(spark, sf_dir):
    f = fr.frontier(sources.price_duration(spark, sf_dir, "day"))
    return f.groupBy((F.weekday("t") >= 5).alias("weekend")).agg(F.countDistinct("t").alias("n_days"), F.count("*").alias("n_pts"), F.min("y").alias("best_y"))


def _outcomes(spark, sf_dir):
    return sources.table(spark, sf_dir, "events").select(F.lit("all").alias("ds"), F.date_trunc("day", "ts").cast("timestamp").alias("t"), F.round(F.col("value") * 100).cast("long").alias("x"), F.get_json_object("props", "$.k").cast("long").alias("y"), F.col("ts").cast("timestamp").alias("ts")).where("x is not null and y is not null")


@query("SELECT strftime(w, '%Y-%m-%d') AS t, count(*) AS n_x FROM (SELECT DISTINCT date_trunc('day', ts) - to_days(CAST(k AS INTEGER)) AS w, CAST(round(value * 100) AS BIGINT) AS x FROM events, (SELECT unnest(range(0, 3)) AS k) WHERE value IS NOT NULL) GROUP BY w")
def sliding_grid(spark, sf_dir):
    return _t(upkeep.windowed_grids(_outcomes(spark, sf_dir), "3 days", "1 day")).groupBy("t").agg(F.count("*").alias("n_x"))


@query("WITH e AS (SELECT event_type AS ds, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY event_type ORDER BY ts) < INTERVAL 10 MINUTE THEN 0 ELSE 1 END AS new FROM events), s AS (SELECT ds, ts, sum(new) OVER (PARTITION BY ds ORDER BY ts, new DESC ROWS UNBOUNDED PRECEDING) AS id FROM e) SELECT ds, count(*) AS n_sessions, CAST(max(n) AS BIGINT) AS longest FROM (SELECT ds, id, count(*) AS n FROM s GROUP BY ds, id) GROUP BY ds")
def session_grid(spark, sf_dir):
    rows = sources.table(spark, sf_dir, "events").select(F.col("event_type").alias("ds"), "ts", F.lit(0).alias("x"), F.lit(0).alias("y"))
    return upkeep.session_grids(rows, "10 minutes").groupBy("ds").agg(F.count("*").alias("n_sessions"), F.max("n").alias("longest"))


@query(f"{B2} SELECT {T}, x, y FROM f")
def stream_frontier(spark, sf_dir):
    """The events replayed as a stream of files, to the end; the last version of each frontier."""
    source, out, check = (new_path(spark, k) for k in ("events_in", "updates", "checkpoint"))
    _outcomes(spark, sf_dir).repartition(4).write.parquet(source)
    stream = spark.readStream.schema(spark.read.parquet(source).schema).option("maxFilesPerTrigger", 2).parquet(source)
    # parquet files take appended rows only, so each batch of updates is one write
    q = upkeep.frontier_stream(stream).writeStream.outputMode("update").option("checkpointLocation", check).trigger(availableNow=True)
    q = q.foreachBatch(lambda batch, k: batch.write.mode("append").parquet(out)).start()
    q.awaitTermination()
    return _t(upkeep.latest(spark.read.parquet(out))).select("t", "x", "y")


@query(f"{B2} SELECT {T}, x, y FROM f")
def stream_upkeep_with_late_rows(spark, sf_dir):
    """Batches of raw outcomes; late rows take the side path and are merged at the end."""
    source, out, late, check = (new_path(spark, k) for k in ("events_in", "updates", "late", "checkpoint"))
    _outcomes(spark, sf_dir).repartition(3).write.parquet(source)
    schema = spark.read.parquet(source).schema
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(source)
    upkeep.write_upkeep(stream, out, late, check).awaitTermination()
    parts = spark.read.schema("ds string, t timestamp, x long, y long").parquet(out).unionByName(spark.read.schema(schema).parquet(late).select("ds", "t", "x", "y"))
    return _t(fr.frontier(parts)).select("t", "x", "y")


@query(f"{B2} SELECT {T}, x, y FROM f")
def upsert_frontier(spark, sf_dir):
    rows = _outcomes(spark, sf_dir)
    old = fr.frontier(rows.where("y < 50"))
    return _t(upkeep.upsert_outcomes(old, rows.where("y >= 50"))[0]).select("t", "x", "y")


@query(f"{B1}, {o.MATRIX}, {o.layers(5)}, {o.of_cuts(CUTS5)} SELECT 'all' AS ds, range_id, lo_pos, hi_pos, (SELECT CAST(cost AS BIGINT) FROM q5 WHERE i = (SELECT max(pos) FROM p)) AS total_loss FROM rg")
def sql_recommend(spark, sf_dir):
    udx.register(spark)
    c = months(spark, sf_dir)
    c.frontiers.select("ds", "pos", "x", "y", F.lit(c.bounds.x).alias("bx"), F.lit(c.bounds.y).alias("by")).createOrReplaceTempView("tradeoff_frontiers_view")
    return spark.sql("select * from recommend_ranges(table(tradeoff_frontiers_view) partition by (ds), 5)")


# Families ----------------------------------------------------------------------------


def _family(kind: str, law: str):
    def run(spark, sf_dir):
        return fr.frontier(sources.family(spark, sf_dir, kind, law=law)).select("t", "x", "y")

    return run


for _kind, _law in (("independent", "none"), ("correlated", "none"), ("anticorrelated", "none"), ("independent", "normal"), ("independent", "zipf"), ("independent", "exponential"), ("correlated", "normal_shift"), ("independent", "random_shift")):
    query(f"WITH {o.family(_kind, _law)}, a AS (SELECT t, x, min(y) AS y FROM g GROUP BY t, x), b AS (SELECT *, {o.low('t')} AS pm FROM a) SELECT t, x, y FROM b WHERE pm IS NULL OR y < pm", f"g3_{_kind}" + ("" if _law == "none" else f"_{_law}"))(_family(_kind, _law))


@query(o.synthetic("anticorrelated", 40))
def synthetic_source(spark, sf_dir):
    from ..sources import synthetic

    u, v = sources.deviates()
    t = F.expr(f"cast(l_orderkey as bigint) * 40 div {sources.orders_span(spark, sf_dir)}")
    lines = sources.table(spark, sf_dir, "lineitem").select(t.alias("t"), u.alias("u"), v.alias("v"))
    g = fr.frontiers_by_task(synthetic.of_rows(lines, "anticorrelated"), "t", "x", ["y"])
    return fr.frontier(g.select(F.lit("anticorrelated").alias("ds"), "t", "x", "y"))


# Experiments -------------------------------------------------------------------------

for _name, _run in WORKLOADS.items():
    query(name=_name)(_run)
