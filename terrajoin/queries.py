"""The join, its variants, baselines and applications as queries over the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import oracles as O
from .fixtures import points, table
from .functions import columns as C
from .operators import apps
from .operators import neighbours as N
from .operators.join import overlap_join
from .plans.diagram import as_structs, diagram, materialise

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}

SUPP, CUST, PART, ORD = (O.uniform(c) for c in ("U-supp", "U-cust", "U-part", "U-ord"))


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def _joined(p: str, q: str, **kw):
    return lambda spark, d: overlap_join(points(spark, d, p), points(spark, d, q), **{"distinct_places": True, **kw})


for _name, _kw in {
    "brute": {"method": "brute"},
    "full": {"method": "full"},
    "partial": {"method": "partial"},
    "lazy": {"method": "lazy"},
    "lazy_refine_cell": {"method": "lazy", "refine": "cell"},
    "lazy_small_tiles": {"method": "lazy", "tile_points": 24},
    "full_small_tiles": {"method": "full", "tile_points": 24},
    "lazy_collapsed": {"method": "lazy", "distinct_places": False},
}.items():
    query(f"overlap_{_name}_supp_cust", O.pairs(SUPP, CUST, 48))(_joined("U-supp", "U-cust", **_kw))
for _name in ("full", "partial", "lazy"):
    query(f"overlap_{_name}_cust_part", O.pairs(CUST, PART, 48))(_joined("U-cust", "U-part", method=_name, tile_points=500))
    query(f"overlap_{_name}_embeddings", O.pairs(O.embeddings(0), O.embeddings(2), 80))(_joined("G-01", "G-23", method=_name))
query("overlap_lazy_signup_purchase")(_joined("E-signup", "E-purchase", tile_points=500))
query("overlap_partial_signup_purchase")(_joined("E-signup", "E-purchase", method="partial", tile_points=500))
query("overlap_degenerate_part_supp")(lambda spark, d: overlap_join(points(spark, d, "D-part"), points(spark, d, "U-supp"), "full"))
query("overlap_degenerate_strict")(lambda spark, d: overlap_join(points(spark, d, "D-part"), points(spark, d, "U-supp"), "lazy", duplicates="strict"))


@query("overlap_self_supp", f"select id as p_id, id as q_id from ({SUPP})")
def overlap_self(spark, d):
    """A set joined with itself: interiors meet only on the diagonal."""
    s = points(spark, d, "U-supp")
    return overlap_join(s, s, "full", distinct_places=True)


@query("overlap_stored_diagrams", O.pairs(SUPP, CUST, 48))
def overlap_stored(spark, d):
    p, q = points(spark, d, "U-supp"), points(spark, d, "U-cust")
    return overlap_join(p, q, distinct_places=True, cells_p=materialise(diagram(p)), cells_q=materialise(diagram(q)))


@query("overlap_targets", O.in_pairs(SUPP, CUST, "select r.* from r join supplier s on s.s_suppkey = p_id join customer c on c.c_custkey = q_id where s_acctbal > 0 and c_mktsegment = 'BUILDING'", 48))
def overlap_targets(spark, d):
    """Only some points are reported; all of them shape the cells."""
    tp = table(spark, d, "supplier").where("s_acctbal > 0").select(F.col("s_suppkey").alias("id"))
    tq = table(spark, d, "customer").where("c_mktsegment = 'BUILDING'").select(F.col("c_custkey").alias("id"))
    return overlap_join(points(spark, d, "U-supp"), points(spark, d, "U-cust"), targets_p=tp, targets_q=tq, distinct_places=True)


@query("regions_area_share", O.regions(SUPP, CUST, 48) + f"select cast(p_id as bigint) as p_id, cast(q_id as bigint) as q_id, round(area / {O.B * O.B}, 6) as share from ar")
def regions_area_share(spark, d):
    r = overlap_join(points(spark, d, "U-supp"), points(spark, d, "U-cust"), what="regions", distinct_places=True)
    return r.select("p_id", "q_id", F.round(F.col("area") / F.lit(O.B * O.B), 6).alias("share"))


@query("cells_vertices_count", O.overlay(CUST, SUPP, 48) + "select cast(id as bigint) as id, count(distinct {'x': round(x, 1), 'y': round(y, 1)}) as vertices from pv group by id")
def cells_vertices_count(spark, d):
    return as_structs(diagram(points(spark, d, "U-cust"))).select("id", F.size("poly").cast("long").alias("vertices"))


@query("cells_area_share", O.overlay(CUST, SUPP, 48) + ", ar as (" + O.polygon_area("pv", "id") + f") select cast(id as bigint) as id, round(area / {O.B * O.B}, 6) as share from ar")
def cells_area_share(spark, d):
    cells = diagram(points(spark, d, "U-cust"))
    return cells.select("id", F.round(C.area(C.structs("poly")) / F.lit(O.B * O.B), 6).alias("share"))


@query("overlap_multi_three_sets")
def overlap_multi(spark, d):
    return N.overlap_join_multi([points(spark, d, c) for c in ("U-supp", "U-cust", "G-01")]).select("id_0", "id_1", "id_2")


_line = lambda t, k, v: f"select cast({k} as bigint) as id, cast({v} as double) as v from {t}"


def _intervals(s: str, lo: float, hi: float) -> str:
    return f"select id, a, b from ({s}) join (select v, coalesce((lag(v) over (order by v) + v) / 2, {lo}) as a, coalesce((lead(v) over (order by v) + v) / 2, {hi}) as b from (select distinct v from ({s}))) using (v)"


@query(
    "overlap_1d",
    f"select p.id as p_id, q.id as q_id from ({_intervals(_line('customer', 'c_custkey', 'c_acctbal'), -1e5, 1e5)}) p join ({_intervals(_line('supplier', 's_suppkey', 's_acctbal'), -1e5, 1e5)}) q on greatest(p.a, q.a) < least(p.b, q.b)",
)
def overlap_1d(spark, d):
    p = table(spark, d, "customer").select(F.col("c_custkey").alias("id"), F.col("c_acctbal").alias("v"))
    q = table(spark, d, "supplier").select(F.col("s_suppkey").alias("id"), F.col("s_acctbal").alias("v"))
    return N.overlap_join_1d(p, q, -1e5, 1e5)


# --- baselines ---------------------------------------------------------------------------------------------------

D2 = "(p.x-q.x)*(p.x-q.x)+(p.y-q.y)*(p.y-q.y)"


@query("distance_join", f"select p.id as p_id, q.id as q_id, round(sqrt({D2}), 4) as d from ({SUPP}) p, ({CUST}) q where {D2} <= 40000.0 * 40000.0")
def distance_join(spark, d):
    return N.distance_join(points(spark, d, "U-supp"), points(spark, d, "U-cust"), 40000.0).withColumn("d", F.round("d", 4))


@query("closest_pairs", f"select row_number() over (order by {D2}, p.id, q.id) as rank, p.id as p_id, q.id as q_id, round(sqrt({D2}), 4) as d from ({SUPP}) p, ({CUST}) q order by {D2}, p.id, q.id limit 50")
def closest_pairs(spark, d):
    return N.closest_pairs(points(spark, d, "U-supp"), points(spark, d, "U-cust"), 50).withColumn("d", F.round("d", 4))


@query("all_nn", O.nearest(ORD, SUPP))
def all_nn(spark, d):
    return N.all_nn(points(spark, d, "U-ord"), points(spark, d, "U-supp"), tile_points=50).select("l_id", "p_id")


@query("nearest_query", f"select id as p_id, (x-500000)*(x-500000)+(y-500000)*(y-500000) as d2 from ({ORD}) order by d2, p_id limit 5")
def nearest_query(spark, d):
    return N.nearest(points(spark, d, "U-ord"), 500000, 500000, 5)


@query("reverse_nn", f"select p_id, count(*) as n, cast(sum(l_id) as bigint) as total from ({O.nearest(CUST, SUPP)}) group by p_id")
def reverse_nn(spark, d):
    r = N.reverse_nn(points(spark, d, "U-supp"), points(spark, d, "U-cust"))
    return r.select("p_id", F.size("q_ids").cast("long").alias("n"), F.aggregate("q_ids", F.lit(0).cast("long"), lambda s, x: s + x).alias("total"))


BOTH = f"select a.l_id, a.p_id, b.p_id as q_id from ({O.nearest(ORD, SUPP)}) a join ({O.nearest(ORD, CUST)}) b using (l_id)"


@query("locate_pairs", BOTH)
def locate_pairs(spark, d):
    return apps.nearest_pairs(points(spark, d, "U-ord"), points(spark, d, "U-supp"), points(spark, d, "U-cust"))


for _plan in ("allnn", "overlap"):
    query(f"grouped_nn_{_plan}", f"select p_id, q_id, count(*) as n from ({BOTH}) group by all")(
        lambda spark, d, plan=_plan: apps.grouped(points(spark, d, "U-ord"), points(spark, d, "U-supp"), points(spark, d, "U-cust"), plan)
    )


@query("distance_contrast", O.in_pairs(SUPP, CUST, f", near as (select p.id as p_id, q.id as q_id, {D2} as d from ({SUPP}) p, ({CUST}) q order by d, p_id, q_id limit 300), miss as (select * from near anti join r using (p_id, q_id)) select 'close, no result' as kind, p_id, q_id from miss union all select 'result, farther', r.p_id, r.q_id from r join ({SUPP}) p on p.id = p_id join ({CUST}) q on q.id = q_id where {D2} > (select max(d) from miss)", 48))
def distance_contrast(spark, d):
    p, q = points(spark, d, "U-supp"), points(spark, d, "U-cust")
    return N.distance_contrast(p, q, 300, overlap_join(p, q, distinct_places=True))


# --- applications ------------------------------------------------------------------------------------------------


@query("promotion", f"select p_id, q_id, cast(sum(c) as bigint) as n, round(sum(s) / sum(c), 4) as avg_balance, max_by(segment, {{'c': c, 's': segment}}) as segment from (select p_id, q_id, c_mktsegment as segment, count(*) as c, sum(c_acctbal) as s from (select a.l_id, a.p_id, b.p_id as q_id from ({O.nearest(CUST, SUPP)}) a join ({O.nearest(CUST, PART)}) b using (l_id)) join customer on c_custkey = l_id group by all) group by p_id, q_id")
def promotion(spark, d):
    who = table(spark, d, "customer").select(F.col("c_custkey").alias("id"), F.col("c_acctbal").alias("balance"), F.col("c_mktsegment").alias("segment"))
    return apps.promotion(points(spark, d, "U-supp"), points(spark, d, "U-part"), points(spark, d, "U-cust"), who)


@query("decision_support", O.in_pairs(SUPP, CUST, "select q_id, count(*) as partners, round(avg(s_acctbal), 4) as avg_balance, min(s_acctbal) as min_balance, (select count(*) from nation) - count(distinct s_nationkey) as missing from r join supplier on s_suppkey = p_id group by q_id", 48))
def decision_support(spark, d):
    pay = table(spark, d, "supplier").select(F.col("s_suppkey").alias("p_id"), F.col("s_acctbal").alias("balance"), F.col("s_nationkey").alias("kind"))
    return apps.decision_support(_joined("U-supp", "U-cust")(spark, d), pay, table(spark, d, "nation").select("n_nationkey"))


@query("multi_objective", O.in_pairs(SUPP, PART, "select r.* from r join supplier on s_suppkey = p_id join part on p_partkey = q_id where s_acctbal > 5000 and p_size >= 25", 48))
def multi_objective(spark, d):
    good_p = table(spark, d, "supplier").where("s_acctbal > 5000").select(F.col("s_suppkey").alias("p_id"))
    good_q = table(spark, d, "part").where("p_size >= 25").select(F.col("p_partkey").alias("q_id"))
    return apps.multi_objective(_joined("U-supp", "U-part")(spark, d), good_p, good_q)


@query("bandwidth_share", O.regions(SUPP, CUST, 48) + "select cast(p_id as bigint) as p_id, cast(q_id as bigint) as q_id, round(area / sum(area) over (partition by p_id), 6) as share from ar")
def bandwidth_share(spark, d):
    return apps.bandwidth_share(_joined("U-supp", "U-cust", what="regions")(spark, d))


@query("heaviest_regions", f"select p_id, q_id, round(sum(o_totalprice), 2) as weight from ({BOTH}) join orders on o_orderkey = l_id group by all order by weight desc, p_id, q_id limit 10")
def heaviest_regions(spark, d):
    w = table(spark, d, "orders").select(F.col("o_orderkey").alias("id"), F.col("o_totalprice").alias("weight"))
    return apps.heaviest_regions(points(spark, d, "U-ord"), w, points(spark, d, "U-supp"), points(spark, d, "U-cust"), 10)


# --- measures of results -----------------------------------------------------------------------------------------


@query("result_size_ratio", O.in_pairs(SUPP, CUST, f"select count(*) as pairs, round(count(*) / (select (select count(*) from ({SUPP})) + (select count(*) from ({CUST}))), 6) as ratio from r", 48))
def result_size_ratio(spark, d):
    p, q = points(spark, d, "U-supp"), points(spark, d, "U-cust")
    n, m = p.sites.agg(F.count("*").alias("n")), q.sites.agg(F.count("*").alias("m"))
    r = overlap_join(p, q, distinct_places=True).agg(F.count("*").alias("pairs"))
    return r.crossJoin(n).crossJoin(m).select("pairs", F.round(F.col("pairs") / (F.col("n") + F.col("m")), 6).alias("ratio"))


@query("exactness_methods", "select 0 as only_left, 0 as only_right")
def exactness_methods(spark, d):
    """Set differences of the full and the lazy join, both ways."""
    a, b = (materialise(_joined("U-cust", "U-part", method=m, tile_points=500)(spark, d)) for m in ("full", "lazy"))
    return a.exceptAll(b).agg(F.count("*").cast("int").alias("only_left")).crossJoin(b.exceptAll(a).agg(F.count("*").cast("int").alias("only_right")))


@query("unmatched_points", "select cast(0 as bigint) as n where false")
def unmatched_points(spark, d):
    """Every point has a partner, so nothing is left over."""
    p = points(spark, d, "U-supp")
    return p.sites.join(_joined("U-supp", "U-cust")(spark, d), F.col("id") == F.col("p_id"), "left_anti").select(F.col("id").alias("n"))


from .experiments.workloads import WORKLOADS  # noqa: E402

QUERIES.update(WORKLOADS)
ORACLES["b04_external_cost_model"] = "select 'b04' as workload, 'external' as method, 'model' as param, 'pages' as measure, cast(3 * ceil(count(*) / 28.0) as double) as value from orders"

from . import surrounding as _surrounding  # noqa: E402

QUERIES.update(_surrounding.QUERIES)
ORACLES.update(_surrounding.ORACLES)

from .operators import probe as _probe  # noqa: E402


@query("m8_probe_polygons", O.pairs(SUPP, CUST, 48))
def m8_probe_polygons(spark, d):
    """The cells of Q as plain polygons against the sites of P."""
    return _probe.probe(materialise(diagram(points(spark, d, "U-cust")).select("id", "poly")), points(spark, d, "U-supp"))


@query("m8_classify", "select true as inside_join, true as dominated_dont, true as some_undecided")
def m8_classify(spark, d):
    """Points inside a cell are partners, dominated ones are not, the others need their cells."""
    p, q = points(spark, d, "U-supp"), points(spark, d, "U-cust")
    pairs = materialise(overlap_join(p, q, distinct_places=True))
    return _probe.case_counts(p, q, 300000.0, pairs).agg(
        F.bool_and((F.col("case") != "inside") | F.col("hit")).alias("inside_join"),
        F.bool_and((F.col("case") != "dominated") | ~F.col("hit")).alias("dominated_dont"),
        (F.count_if(F.col("case") == "undecided") > 0).alias("some_undecided"),
    )


for _curve in ("hilbert", "morton", "leaf"):
    query(f"m13_order_{_curve}", CUST)(lambda spark, d, curve=_curve: _probe.ordered(points(spark, d, "U-cust"), curve).select("id", "x", "y"))


@query("c12_engine_costs")
def c12_engine_costs(spark, d):
    return _probe.engine_costs(points(spark, d, "U-ord"))


@query("g7_group_centroid", f"select 1 as one, cast({O.B} / 2 as double) as x, cast({O.B} / 2 as double) as y")
def g7_group_centroid(spark, d):
    """The cells of a whole set fill the box, so their common middle by area is the box's."""
    cells = as_structs(diagram(points(spark, d, "U-cust"))).withColumn("one", F.lit(1))
    return _probe.group_centroid(cells, "one").select("one", F.round("x", 3).alias("x"), F.round("y", 3).alias("y"))
