"""The registered queries over the given tables, and SQL that says the same without labels or kernels.

The SQL walks each order's graph once, here, into a bit mask of all values that a
value beats or equals; dominance is then arithmetic.  All queries read whole
tables.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import cache

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from partialsky import workloads as wl
from partialsky.baselines.scans import KINDS, baseline_dynamic, baseline_skyline, false_hits
from partialsky.checks import precedence_violations
from partialsky.domains.labels import LabelTable, RangeLabels
from partialsky.domains.order import PoDomain, closure_frame, containment, domain_stats, extension_frame, hierarchy_domain, preference_domain, subset_lattice
from partialsky.functions.columns import prefers_col, reaches_col
from partialsky.metrics import measure_waves
from partialsky.operators import derived
from partialsky.operators.dynamic import DynamicQuery, GroupStore, QueryCache, _specification, dynamic_skyline, query_point_skyline, visit_levels
from partialsky.operators.static import progressive_skyline, static_skyline
from partialsky.plans.encode import encode
from partialsky.spec import SkylineSpec, po, to
from partialsky.streaming.incremental import merge, windowed

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}

PRIORITY = PoDomain.from_edges(["1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW"], [("1-URGENT", "2-HIGH"), ("1-URGENT", "3-MEDIUM"), ("2-HIGH", "5-LOW"), ("3-MEDIUM", "5-LOW")])
STATUS = PoDomain.from_edges(["F", "O", "P"], [("O", "F")])
FLAG = PoDomain.from_edges(["A", "N", "R"], [("N", "A"), ("N", "R")])
LANG = PoDomain.from_edges(["en", "fr", "de", "es"], [("en", "fr"), ("en", "de"), ("fr", "es"), ("de", "es")])
EVENT_HOURS = [(a, b) for a in range(24) for b in range(a, 24)]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def quoted(v) -> str:
    return "'" + v.replace("'", "''") + "'" if isinstance(v, str) else str(v)


def rank_sql(col: str, domain: PoDomain) -> tuple[str, str]:
    """(place, mask) of a value: the mask has a bit for each place it beats or equals."""
    below = domain.closure()
    place = " ".join(f"WHEN {quoted(v)} THEN {n}" for v, n in domain.node_of.items())
    mask = " ".join(f"WHEN {quoted(v)} THEN {sum(1 << x for x in below[n] | {n})}" for v, n in domain.node_of.items())
    return f"CASE {col} {place} END", f"CASE {col} {mask} END::BIGINT"


def skyline_sql(base: str, tos: list[tuple[str, str]], pos: list[tuple[str, PoDomain]], columns: str, where: str = "TRUE", tests: list[str] | None = None) -> str:
    """Rows of a base query that no row beats.

    ``tests`` are further conditions over a and b that a is no worse, with
    equality where the columns they use agree.  Rows that beat others may be
    thinned first to those that a running minimum keeps in their group, for two
    coordinates.
    """
    cols, no_worse, differs = [], [], []
    for i, (e, direction) in enumerate(tos):
        cols.append(f"({e})::DOUBLE * {1 if direction == 'min' else -1} AS t{i}_")
        no_worse.append(f"a.t{i}_ <= b.t{i}_")
        differs.append(f"a.t{i}_ <> b.t{i}_")
    for i, (c, d) in enumerate(pos):
        place, mask = rank_sql(c, d)
        cols += [f"{place} AS o{i}_", f"{mask} AS m{i}_"]
        no_worse.append(f"(a.m{i}_ >> b.o{i}_) & 1 = 1")
        differs.append(f"a.o{i}_ <> b.o{i}_")
    for t, d in tests or []:
        no_worse.append(t)
        differs.append(d)
    thin = "SELECT * FROM r_"
    if len(tos) == 2 and not tests:
        by = ", ".join(f"o{i}_" for i in range(len(pos)))
        over = f"({'PARTITION BY ' + by if by else ''} ORDER BY t0_, t1_ ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)"
        thin = f"SELECT * FROM (SELECT *, min(t1_) OVER {over} AS p_ FROM r_) WHERE p_ IS NULL OR t1_ < p_"
    return f"WITH r_ AS (SELECT *, {', '.join(cols)} FROM ({base}) WHERE {where}), s_ AS ({thin})\nSELECT {columns} FROM r_ b WHERE NOT EXISTS (SELECT 1 FROM s_ a WHERE {' AND '.join(no_worse)} AND ({' OR '.join(differs)}))"


def register(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql is not None:
        SQL[name] = sql


# domains and labels

_SETS_OF = {h: f"SELECT DISTINCT m1 AS v FROM ({wl.sql(1, 1, 'independent', h)})" for h in (2, 4, 6)}
_STEPS = "e(better, worse) AS (SELECT a.v, b.v FROM n a JOIN n b ON (a.v & b.v) = a.v AND bit_count(b.v - a.v) = 1 AND a.v < b.v)"
_PATHS = f"{_STEPS}, p AS (SELECT * FROM e UNION SELECT p.better, e.worse FROM p JOIN e ON p.worse = e.better)"
_CLOSURE = f"WITH RECURSIVE n(v) AS ({_SETS_OF[4]}), {_PATHS}"
_PLACES = "SELECT DISTINCT 'R' || n_regionkey AS better, 'N' || n_nationkey AS worse FROM nation UNION SELECT DISTINCT 'N' || c_nationkey, 'C' || c_custkey FROM customer"


def _found_sets(s: SparkSession, d: str, h: int) -> PoDomain:
    """The sets of up to ``h`` objects that occur among the rows of lineitem; a set is preferred to one with an object more."""
    rows = wl.synthetic(table(s, d, "lineitem"), 1, 1, "independent", h).select("m1").distinct().orderBy("m1")
    found = [r[0] for r in rows.limit((1 << h) + 1).collect()]
    there = set(found)
    return PoDomain.from_edges(found, [(v, v | 1 << i) for v in found for i in range(h) if not v >> i & 1 and v | 1 << i in there])


def _places(s: SparkSession, d: str) -> DataFrame:
    """Regions, their nations, and the customers of these."""
    nations = table(s, d, "nation").select(F.concat(F.lit("R"), "n_regionkey").alias("better"), F.concat(F.lit("N"), "n_nationkey").alias("worse"))
    return nations.unionByName(table(s, d, "customer").select(F.concat(F.lit("N"), "c_nationkey").alias("better"), F.concat(F.lit("C"), "c_custkey").alias("worse")))


register("po_closure", lambda s, d: closure_frame(_places(s, d)), f"WITH RECURSIVE e AS ({_PLACES}), p AS (SELECT * FROM e UNION SELECT p.better, e.worse FROM p JOIN e ON p.worse = e.better) SELECT better, worse FROM p")


def _prefer_pairs(s: SparkSession, d: str) -> DataFrame:
    """Pairs by labels: both the containment form and the stab form must hold."""
    domain = _found_sets(s, d, 4)
    t = LabelTable.build(domain)
    rows = s.createDataFrame([(v, [i for i in t.intervals[n]], t.tree[n][1]) for v, n in domain.node_of.items()], "v long, i array<struct<lo:int,hi:int>>, p int")
    a, b = rows.alias("a"), rows.alias("b")
    return a.join(b, prefers_col(F.col("a.i"), F.col("b.i")) & reaches_col(F.col("a.i"), F.col("b.p"))).select(F.col("a.v").alias("better"), F.col("b.v").alias("worse"))


register("po_labels_prefer_pairs", _prefer_pairs, f"{_CLOSURE} SELECT better, worse FROM p")


def _missed_pairs(s: SparkSession, d: str) -> DataFrame:
    """The forest joins each set to the one without its lowest object."""
    domain = _found_sets(s, d, 4)
    tree = [(v & (v - 1), v) for v in domain.values if v and v & (v - 1) in domain.node_of]
    return s.createDataFrame(LabelTable.build(domain, forest=tree).missed_pairs(), "better long, worse long")


register("po_tree_missed_pairs", _missed_pairs, f"{_CLOSURE}, f AS (SELECT a.v AS better, b.v AS worse FROM n a JOIN n b ON b.v > 0 AND a.v = (b.v & (b.v - 1))), q AS (SELECT * FROM f UNION SELECT q.better, f.worse FROM q JOIN f ON q.worse = f.better) SELECT * FROM p EXCEPT SELECT * FROM q")


def _height_stats(s: SparkSession, d: str) -> DataFrame:
    rows = []
    for h in (2, 4, 6):
        st = domain_stats(_found_sets(s, d, h), h)
        rows.append((h, st.nodes, st.edges, st.height, st.roots))
    return s.createDataFrame(rows, "h long, nodes long, edges long, height long, roots long")


def _height_sql(h: int) -> str:
    steps = f"WITH RECURSIVE n(v) AS ({_SETS_OF[h]}), {_STEPS}, w(v, l) AS (SELECT v, 0 FROM n UNION SELECT e.worse, w.l + 1 FROM w JOIN e ON e.better = w.v)"
    return f"SELECT * FROM ({steps} SELECT {h}::BIGINT AS h, (SELECT count(*) FROM n) AS nodes, (SELECT count(*) FROM e) AS edges, (SELECT max(l) FROM w)::BIGINT AS height, (SELECT count(*) FROM n WHERE v NOT IN (SELECT worse FROM e)) AS roots)"


register("po_height_stats", _height_stats, " UNION ALL ".join(_height_sql(h) for h in (2, 4, 6)))


def _range_labels(s: SparkSession, d: str) -> DataFrame:
    """How many values each range of ordinals covers, by full, dyadic and scanned labels, and whether the dyadic form took as few pieces as it may."""
    t = LabelTable.build(_found_sets(s, d, 4))
    forms = [RangeLabels(t, m) for m in ("full", "dyadic", "scan")]
    covered = lambda r: sum(hi - lo + 1 for lo, hi in r)
    rows = [(a, b, *(covered(x(a, b)) for x in forms), len(forms[1].pieces(a, b)) <= max(1, 2 * (b - a).bit_length())) for a in range(1, t.n + 1) for b in range(a, t.n + 1)]
    return s.createDataFrame(rows, "first_ordinal long, last_ordinal long, by_full long, by_dyadic long, by_scan long, few_pieces boolean")


register(
    "range_labels_dyadic",
    _range_labels,
    f"""{_CLOSURE}, x AS (SELECT v, row_number() OVER (ORDER BY v) AS o FROM n), below AS (SELECT better AS v, worse AS w FROM p UNION SELECT v, v FROM n),
r AS (SELECT a.o AS lo, b.o AS hi FROM x a JOIN x b ON a.o <= b.o), c AS (SELECT lo, hi, count(DISTINCT w) AS k FROM r JOIN x ON o BETWEEN lo AND hi JOIN below USING (v) GROUP BY lo, hi)
SELECT lo::BIGINT AS first_ordinal, hi::BIGINT AS last_ordinal, k AS by_full, k AS by_dyadic, k AS by_scan, TRUE AS few_pieces FROM c""",
)


def _extension(s: SparkSession, d: str) -> DataFrame:
    """Levels and ordinals by joins, for domains that no driver holds; here over the nations, regions and a top."""
    nations = table(s, d, "nation").select(F.concat(F.lit("R"), "n_regionkey").alias("better"), F.concat(F.lit("N"), "n_nationkey").alias("worse"))
    top = table(s, d, "region").select(F.lit("TOP").alias("better"), F.concat(F.lit("R"), "r_regionkey").alias("worse"))
    return extension_frame(nations.unionByName(top))


register("po_linear_extension_frame", _extension, "WITH v AS (SELECT 'TOP' AS value, 0::BIGINT AS level UNION ALL SELECT 'R' || r_regionkey, 1 FROM region UNION ALL SELECT 'N' || n_nationkey, 2 FROM nation) SELECT value, level, row_number() OVER (ORDER BY level, value) AS ordinal FROM v")

_ORDERS = "SELECT o_orderkey, o_totalprice, o_orderdate, o_orderpriority, o_orderstatus FROM orders"


def _orders(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "orders").select("o_orderkey", "o_totalprice", "o_orderdate", "o_orderpriority", "o_orderstatus")


def _orders_spec(**how) -> SkylineSpec:
    return SkylineSpec([to("o_totalprice"), to("o_orderdate"), po("o_orderpriority", PRIORITY), po("o_orderstatus", STATUS)], **how)


def _encoded(s: SparkSession, d: str) -> DataFrame:
    return encode(_orders(s, d), _orders_spec()).select("_row.o_orderkey", F.col("_o0").alias("priority_ordinal"), F.col("_o1").alias("status_ordinal"))


register("encode_orders", _encoded, "SELECT o_orderkey, CASE o_orderpriority WHEN '1-URGENT' THEN 1 WHEN '2-HIGH' THEN 2 WHEN '3-MEDIUM' THEN 3 WHEN '4-NOT SPECIFIED' THEN 4 ELSE 5 END AS priority_ordinal, CASE o_orderstatus WHEN 'O' THEN 1 WHEN 'F' THEN 2 ELSE 3 END AS status_ordinal FROM orders")

# static skylines on the given tables

_DATE = "epoch_us(o_orderdate)"
_TWO = [("o_totalprice", "min"), (_DATE, "min")]
_ORDERS_SQL = skyline_sql(_ORDERS, _TWO, [("o_orderpriority", PRIORITY), ("o_orderstatus", STATUS)], "o_orderkey, o_totalprice, o_orderdate, o_orderpriority, o_orderstatus")
register("skyline_static_orders", lambda s, d: static_skyline(_orders(s, d), _orders_spec()), _ORDERS_SQL)
for _strategy in ("two_phase", "sorted_scan", "branch_bound", "sql"):
    register(f"skyline_static_orders_{_strategy}", lambda s, d, x=_strategy: static_skyline(_orders(s, d), _orders_spec(), x), _ORDERS_SQL)
register("skyline_static_orders_memory_index", lambda s, d: static_skyline(_orders(s, d), _orders_spec(), "branch_bound", memory_index=True), _ORDERS_SQL)
register("skyline_static_orders_memory_index_off", lambda s, d: static_skyline(_orders(s, d), _orders_spec(), "branch_bound", memory_index=False), _ORDERS_SQL)
for _labels in ("full", "dyadic", "scan"):
    register(f"skyline_static_orders_range_labels_{_labels}", lambda s, d, x=_labels: static_skyline(_orders(s, d), _orders_spec(), "branch_bound", range_labels=x), _ORDERS_SQL)
register("skyline_static_orders_linf_norm", lambda s, d: static_skyline(_orders(s, d), _orders_spec(norm="linf"), "sorted_scan"), _ORDERS_SQL)
register("skyline_static_orders_l2_norm", lambda s, d: static_skyline(_orders(s, d), _orders_spec(norm="l2"), "sorted_scan"), _ORDERS_SQL)


def _progressive(s: SparkSession, d: str, **how) -> DataFrame:
    out = None
    for w in progressive_skyline(_orders(s, d), _orders_spec(), **how):
        out = w if out is None else out.unionByName(w)
    return out


register("skyline_progressive_orders", lambda s, d: _progressive(s, d, waves=4), _ORDERS_SQL)
register("skyline_progressive_branch_bound", lambda s, d: _progressive(s, d, strategy="branch_bound"), _ORDERS_SQL)
register("progress_curve", lambda s, d: measure_waves(progressive_skyline(_orders(s, d), _orders_spec(), waves=4), s, "orders").progress)

TYPES = ("PROMO", "STANDARD", "MEDIUM", "SMALL", "ECONOMY", "LARGE")


@cache
def _layers(values: tuple[str, ...], width: int) -> PoDomain:
    """Layers of ``width`` values; each value beats two of the next layer."""
    rows = [values[i : i + width] for i in range(0, len(values), width)]
    edges = [(a, below[(i + k) % len(below)]) for up, below in zip(rows, rows[1:]) for i, a in enumerate(up) for k in range(min(2, len(below)))]
    return PoDomain.from_edges(values, edges)


BRANDS = tuple(f"Brand#{i}" for i in range(1, 26))
_PART = "SELECT p_partkey, p_retailprice, p_size, p_brand, p_type FROM part"


def _part(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "part").select("p_partkey", "p_retailprice", "p_size", "p_brand", "p_type")


def _part_spec() -> SkylineSpec:
    return SkylineSpec([to("p_retailprice"), to("p_size", "max"), po("p_brand", _layers(BRANDS, 5))])


_PART_SQL = skyline_sql(_PART, [("p_retailprice", "min"), ("p_size", "max")], [("p_brand", _layers(BRANDS, 5))], "p_partkey, p_retailprice, p_size, p_brand, p_type")
register("skyline_static_part", lambda s, d: static_skyline(_part(s, d), _part_spec(), "two_phase"), _PART_SQL)
register(
    "skyline_static_part_types",
    lambda s, d: static_skyline(_part(s, d), SkylineSpec([to("p_retailprice"), to("p_size", "max"), po("p_brand", _layers(BRANDS, 5)), po("p_type", _layers(TYPES, 2))])),
    skyline_sql(_PART, [("p_retailprice", "min"), ("p_size", "max")], [("p_brand", _layers(BRANDS, 5)), ("p_type", _layers(TYPES, 2))], "p_partkey, p_retailprice, p_size, p_brand, p_type"),
)
for _kind in (*KINDS, "brute_force"):
    register(f"baseline_{_kind}", lambda s, d, x=_kind: baseline_skyline(_part(s, d), _part_spec(), x), _PART_SQL)

_FLAG_TOS = [("l_extendedprice", "min"), ("l_discount", "max"), ("l_tax", "min")]
_LINES = "SELECT l_orderkey, l_linenumber, l_extendedprice, l_discount, l_tax, l_returnflag FROM lineitem"
register(
    "skyline_static_lineitem",
    lambda s, d: static_skyline(table(s, d, "lineitem").select("l_orderkey", "l_linenumber", "l_extendedprice", "l_discount", "l_tax", "l_returnflag"), SkylineSpec([to("l_extendedprice"), to("l_discount", "max"), to("l_tax"), po("l_returnflag", FLAG)]), "two_phase"),
    # the cheapest rows of each discount, tax and flag are the only ones that can stay, or are needed to beat others
    skyline_sql("SELECT * FROM (" + _LINES + ") QUALIFY l_extendedprice = min(l_extendedprice) OVER (PARTITION BY l_discount, l_tax, l_returnflag)", _FLAG_TOS, [("l_returnflag", FLAG)], "l_orderkey, l_linenumber, l_extendedprice, l_discount, l_tax, l_returnflag"),
)

_SEGMENT = preference_domain(chains=[["BUILDING", "MACHINERY"], ["AUTOMOBILE", "MACHINERY"], ["BUILDING", "HOUSEHOLD"]], values=["AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY"])


def _nations(s: SparkSession, d: str) -> PoDomain:
    """Regions stand over their nations; key order prefers a region's first nation to its others."""
    rows = table(s, d, "nation").select(F.concat(F.lit("N"), "n_nationkey").alias("child"), F.concat(F.lit("R"), "n_regionkey").alias("parent"))
    return hierarchy_domain(rows, "child", "parent")


_NATION_OF = "CASE WHEN {k} % 3 = 0 THEN 'R' || n_regionkey ELSE 'N' || n_nationkey END"


def _located(s: SparkSession, d: str, name: str, p: str) -> DataFrame:
    """Every third key is known by region only, so that both levels of the hierarchy occur."""
    n = table(s, d, "nation")
    key = F.col(f"{p}_{'custkey' if p == 'c' else 'suppkey'}")
    place = F.when(key % 3 == 0, F.concat(F.lit("R"), F.col("n_regionkey"))).otherwise(F.concat(F.lit("N"), F.col("n_nationkey")))
    return table(s, d, name).join(F.broadcast(n), F.col(f"{p}_nationkey") == F.col("n_nationkey")).withColumn("place", place)


def _nation_test(m: str = "place") -> tuple[str, str]:
    return f"(a.{m} = b.{m} OR a.{m} = 'R' || b.n_regionkey)", f"a.{m} <> b.{m}"


register(
    "skyline_static_customer_hierarchy",
    lambda s, d: static_skyline(_located(s, d, "customer", "c").select("c_custkey", "c_acctbal", "place", "c_mktsegment"), SkylineSpec([to("c_acctbal", "max"), po("place", _nations(s, d)), po("c_mktsegment", _SEGMENT)]), "two_phase"),
    skyline_sql(f"SELECT c_custkey, c_acctbal, {_NATION_OF.format(k='c_custkey')} AS place, c_mktsegment, n_regionkey FROM customer JOIN nation ON c_nationkey = n_nationkey", [("c_acctbal", "max")], [("c_mktsegment", _SEGMENT)], "c_custkey, c_acctbal, place, c_mktsegment", tests=[_nation_test()]),
)
register(
    "skyline_static_supplier",
    lambda s, d: static_skyline(_located(s, d, "supplier", "s").select("s_suppkey", "s_acctbal", "place"), SkylineSpec([to("s_acctbal", "max"), po("place", _nations(s, d))])),
    skyline_sql(f"SELECT s_suppkey, s_acctbal, {_NATION_OF.format(k='s_suppkey')} AS place, n_regionkey FROM supplier JOIN nation ON s_nationkey = n_nationkey", [("s_acctbal", "max")], [], "s_suppkey, s_acctbal, place", tests=[_nation_test()]),
)
register(
    "skyline_region_nation",
    lambda s, d: static_skyline(table(s, d, "nation").join(F.broadcast(table(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "r_name"), SkylineSpec([to("n_nationkey"), po("r_name", PoDomain.from_edges(["AFRICA", "AMERICA", "ASIA", "EUROPE", "MIDDLE EAST"], [("ASIA", "AFRICA"), ("EUROPE", "AFRICA")]))], unknown="isolated")),
    skyline_sql("SELECT n_nationkey, r_name FROM nation JOIN region ON n_regionkey = r_regionkey", [("n_nationkey", "min")], [], "n_nationkey, r_name", tests=[("(a.r_name = b.r_name OR (a.r_name IN ('ASIA', 'EUROPE') AND b.r_name = 'AFRICA'))", "a.r_name <> b.r_name")]),
)

# sets

_PAIRS = ("AF", "AO", "NF", "NO", "RF", "RO")


def _order_sets(s: SparkSession, d: str) -> DataFrame:
    """Orders with the set of return flag and line status of their lines, as a bit mask."""
    bit = F.element_at(F.create_map(*(x for i, p in enumerate(_PAIRS) for x in (F.lit(p), F.lit(1 << i)))), F.concat("l_returnflag", "l_linestatus"))
    lines = table(s, d, "lineitem").groupBy("l_orderkey").agg(F.bit_or(bit).cast("long").alias("kinds"), F.count(F.lit(1)).alias("lines"))
    return table(s, d, "orders").join(lines, F.col("o_orderkey") == F.col("l_orderkey")).select("o_orderkey", "o_totalprice", "lines", "kinds")


_SETS = "SELECT o_orderkey, o_totalprice, lines, kinds FROM orders JOIN (SELECT l_orderkey, count(*) AS lines, bit_or(1 << (" + "CASE l_returnflag || l_linestatus " + " ".join(f"WHEN '{p}' THEN {i}" for i, p in enumerate(_PAIRS)) + " END))::BIGINT AS kinds FROM lineitem GROUP BY l_orderkey) ON o_orderkey = l_orderkey"
_SUBSET = ("(a.kinds & b.kinds) = a.kinds", "a.kinds <> b.kinds")
register("skyline_set_domain_orders", lambda s, d: static_skyline(_order_sets(s, d), SkylineSpec([to("o_totalprice"), to("lines", "max"), po("kinds", subset_lattice(6, prefer="subset"))]), "two_phase"), skyline_sql("SELECT * FROM (" + _SETS + ") QUALIFY o_totalprice = min(o_totalprice) OVER (PARTITION BY lines, kinds)", [("o_totalprice", "min"), ("lines", "max")], [], "o_orderkey, o_totalprice, lines, kinds", tests=[_SUBSET]))
SPARSE = subset_lattice(6, 0.8, prefer="subset")
register("skyline_set_domain_sparse", lambda s, d: static_skyline(_order_sets(s, d).where(F.col("kinds").isin(*SPARSE.values)), SkylineSpec([to("o_totalprice"), to("lines", "max"), po("kinds", SPARSE)]), "two_phase"), skyline_sql(_SETS, [("o_totalprice", "min"), ("lines", "max")], [("kinds", SPARSE)], "o_orderkey, o_totalprice, lines, kinds", where=f"kinds IN ({', '.join(map(str, SPARSE.values))})"))

# intervals

HOURS = containment(EVENT_HOURS, lambda a, b: a[0] <= b[0] and b[1] <= a[1], "superset")


def _days(s: SparkSession, d: str) -> DataFrame:
    """Users' days: sum of values, errors, and the hours between the first and the last event."""
    e = table(s, d, "events").groupBy("user_id", F.to_date("ts").alias("day"))
    hour = F.hour("ts").cast("long")
    return e.agg(F.sum(F.round("value", 4).cast("decimal(18,4)")).alias("total"), F.count(F.when(F.col("event_type") == "error", 1)).alias("errors"), F.struct(F.min(hour).alias("lo"), F.max(hour).alias("hi")).alias("span"))


register(
    "skyline_interval_domain_events",
    lambda s, d: static_skyline(_days(s, d), SkylineSpec([to("total", "max"), to("errors"), po("span", HOURS)]), "two_phase").select("user_id", "day", "total", "errors", F.col("span.lo").alias("lo"), F.col("span.hi").alias("hi")),
    skyline_sql("SELECT user_id, ts::DATE AS day, sum(round(value, 4)::DECIMAL(18,4)) AS total, count(*) FILTER (event_type = 'error') AS errors, min(hour(ts)) AS lo, max(hour(ts)) AS hi FROM events GROUP BY 1, 2", [("total", "max"), ("errors", "min")], [], "user_id, day, total, errors, lo, hi", tests=[("a.lo <= b.lo AND a.hi >= b.hi", "a.lo <> b.lo OR a.hi <> b.hi")]),
)

# other tables

register(
    "skyline_documents_labels",
    lambda s, d: static_skyline(table(s, d, "documents").select("doc_id", "n_chars", "lang").join(table(s, d, "labels"), "doc_id", "left"), SkylineSpec([to("n_chars", "max"), to("quality", "max"), to("toxic"), po("lang", LANG)], nulls="exclude"), "two_phase"),
    skyline_sql("SELECT doc_id, n_chars, lang, quality, toxic FROM documents LEFT JOIN labels USING (doc_id)", [("n_chars", "max"), ("quality", "max"), ("toxic", "min")], [("lang", LANG)], "doc_id, n_chars, lang, quality, toxic", where="quality IS NOT NULL AND toxic IS NOT NULL"),
)
SOURCES = tuple(f"src{i}" for i in range(20))
register(
    "skyline_documents_sources",
    lambda s, d: static_skyline(table(s, d, "documents").select("doc_id", "n_chars", "lang", "source"), SkylineSpec([to("n_chars", "max"), to("doc_id"), po("lang", LANG), po("source", _layers(SOURCES, 4))]), "two_phase"),
    skyline_sql("SELECT doc_id, n_chars, lang, source FROM documents", [("n_chars", "max"), ("doc_id", "min")], [("lang", LANG), ("source", _layers(SOURCES, 4))], "doc_id, n_chars, lang, source"),
)
_SITE = "regexp_extract(url, '([^./]+[.][^./]+)(/|$)', 1)"
_HOST = "regexp_extract(url, '^https?://([^/]+)', 1)"


def _sites(s: SparkSession, d: str) -> DataFrame:
    """Every third page is known by its site only, so that hosts and sites both occur."""
    pages = table(s, d, "pages").select("page_id", F.length("html").alias("size"), F.expr(_HOST).alias("host"), F.expr(_SITE).alias("site"))
    return pages.withColumn("place", F.when(F.col("page_id") % 3 == 0, F.col("site")).otherwise(F.col("host")))


register(
    "skyline_pages_hosts",
    lambda s, d: static_skyline(_sites(s, d).select("page_id", "size", "place"), SkylineSpec([to("size"), to("page_id", "max"), po("place", hierarchy_domain(_sites(s, d).where("host <> site"), "host", "site"))], unknown="isolated")),
    skyline_sql(f"SELECT page_id, length(html) AS size, {_SITE} AS site, CASE WHEN page_id % 3 = 0 THEN {_SITE} ELSE {_HOST} END AS place FROM pages", [("size", "min"), ("page_id", "max")], [], "page_id, size, place", tests=[("(a.place = b.place OR a.place = b.site)", "a.place <> b.place")]),
)
register(
    "skyline_pages",
    lambda s, d: static_skyline(table(s, d, "pages").select("page_id", F.length("html").alias("size"), F.length("url").alias("url_size"), F.regexp_extract("url", r"[.](\w+)/", 1).alias("tld")), SkylineSpec([to("size"), to("url_size"), po("tld", PoDomain.from_edges(["com", "net", "org"], [("org", "com")]))], unknown="isolated"), "two_phase"),
    skyline_sql(r"SELECT page_id, length(html) AS size, length(url) AS url_size, regexp_extract(url, '[.](\w+)/', 1) AS tld FROM pages", [("size", "min"), ("url_size", "min")], [], "page_id, size, url_size, tld", tests=[("(a.tld = b.tld OR (a.tld = 'org' AND b.tld = 'com'))", "a.tld <> b.tld")]),
)
_ROLES = ("assistant", "system", "user")


def _conversations(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "conversations").groupBy("conv_id").agg(F.count(F.lit(1)).alias("turns"), F.sum(F.length("text")).alias("chars"), F.array_sort(F.collect_set("role")).alias("roles"))


register(
    "skyline_conversations",
    lambda s, d: static_skyline(_conversations(s, d), SkylineSpec([to("turns", "max"), to("chars"), po("roles", _role_sets())], nulls="exclude"), "two_phase").withColumn("roles", F.array_join("roles", ",")),
    skyline_sql("SELECT conv_id, count(*) AS turns, sum(length(text))::BIGINT AS chars, list_sort(list(DISTINCT role)) AS roles FROM conversations GROUP BY conv_id", [("turns", "max"), ("chars", "min")], [], "conv_id, turns, chars, array_to_string(roles, ',') AS roles", where="chars IS NOT NULL", tests=[("list_has_all(a.roles, b.roles)", "a.roles <> b.roles")]),
)


@cache
def _role_sets() -> PoDomain:
    from itertools import combinations

    sets = [c for n in range(len(_ROLES) + 1) for c in combinations(_ROLES, n)]
    return containment(sets, lambda a, b: set(a) > set(b))


register("skyline_to_only_benchmark", lambda s, d: static_skyline(table(s, d, "benchmark").select("item_id", F.length("text").alias("size")), SkylineSpec([to("size"), to("item_id")])), skyline_sql("SELECT item_id, length(text) AS size FROM benchmark", [("size", "min"), ("item_id", "min")], [], "item_id, size"))



def _false_hits_sql() -> str:
    """Rows that nothing beats along tree paths, and something along other paths."""
    d = _layers(BRANDS, 5)
    t = LabelTable.build(d)
    inside = {n: [x for x in range(d.n) if t.tree[n][0] <= t.tree[x][0] and t.tree[x][1] <= t.tree[n][1]] for n in range(d.n)}
    tree = " ".join(f"WHEN {quoted(v)} THEN {sum(1 << x for x in inside[n])}" for v, n in d.node_of.items())
    place, mask = rank_sql("p_brand", d)
    beats = lambda m: f"EXISTS (SELECT 1 FROM r a WHERE a.p_retailprice <= b.p_retailprice AND (a.{m} >> b.o) & 1 = 1 AND (a.p_retailprice <> b.p_retailprice OR a.o <> b.o))"
    return f"WITH r AS (SELECT *, {place} AS o, {mask} AS m, CASE p_brand {tree} END::BIGINT AS mt FROM part) SELECT p_partkey, p_retailprice, p_size, p_brand, p_type FROM r b WHERE NOT {beats('mt')} AND {beats('m')}"


register("false_hits_part", lambda s, d: false_hits(_part(s, d), SkylineSpec([to("p_retailprice"), po("p_brand", _layers(BRANDS, 5))])), _false_hits_sql())

# dynamic skylines

_Q1 = {"o_orderpriority": PRIORITY, "o_orderstatus": STATUS}
_LOW = preference_domain(chains=[["5-LOW", "1-URGENT"], ["4-NOT SPECIFIED", "1-URGENT"]], values=PRIORITY.values)
_Q2 = {"o_orderpriority": _LOW, "o_orderstatus": PoDomain.from_edges(["F", "O", "P"], [("P", "O"), ("P", "F")])}
_PLAIN = {"o_orderpriority": preference_domain(values=PRIORITY.values), "o_orderstatus": preference_domain(values=STATUS.values)}


def _store(s: SparkSession, d: str) -> GroupStore:
    return GroupStore.build(_orders(s, d), [to("o_totalprice"), to("o_orderdate")], ["o_orderpriority", "o_orderstatus"], buckets=16)


def _dynamic_sql(orders: dict[str, PoDomain]) -> str:
    return skyline_sql(_ORDERS, _TWO, list(orders.items()), "o_orderkey, o_totalprice, o_orderdate, o_orderpriority, o_orderstatus")


register("dynamic_orders_q1", lambda s, d: dynamic_skyline(_store(s, d), DynamicQuery(_Q1), "grouped"), _dynamic_sql(_Q1))
register("dynamic_orders_q2", lambda s, d: dynamic_skyline(_store(s, d), DynamicQuery(_Q2), "grouped"), _dynamic_sql(_Q2))
register("dynamic_precomputed_orders", lambda s, d: dynamic_skyline(_store(s, d), DynamicQuery(_Q2), "precomputed"), _dynamic_sql(_Q2))
register("dynamic_baseline_rebuild", lambda s, d: baseline_dynamic(_store(s, d), DynamicQuery(_Q1)), _dynamic_sql(_Q1))
register("local_skylines_by_group", lambda s, d: (lambda st: st.local.select(*st.columns()))(_store(s, d)), _dynamic_sql(_PLAIN))
_IDEAL = {"o_totalprice": 150000.0, "o_orderdate": 820454400000000.0}
register("dynamic_fully_orders", lambda s, d: dynamic_skyline(_store(s, d), DynamicQuery(_Q1, _IDEAL)), skyline_sql(_ORDERS, [("abs(o_totalprice - 150000.0)", "min"), (f"abs({_DATE}::DOUBLE - 820454400000000.0)", "min")], list(_Q1.items()), "o_orderkey, o_totalprice, o_orderdate, o_orderpriority, o_orderstatus"))


def _refined(s: SparkSession, d: str) -> DataFrame:
    """A coarser order first; the query refines it, so its result comes from the cached rows."""
    store = _store(s, d)
    cached = QueryCache(store)
    coarse = {"o_orderpriority": preference_domain([("1-URGENT", "5-LOW")], values=PRIORITY.values), "o_orderstatus": STATUS}
    cached.get_or_compute(DynamicQuery(coarse))
    out = cached.get_or_compute(DynamicQuery(_Q1))
    if cached.refinements != 1:
        raise AssertionError("the cached result was not refined")
    return out


register("dynamic_cached_refinement", _refined, _dynamic_sql(_Q1))


def _cached_ideal(s: SparkSession, d: str) -> DataFrame:
    """Other ideal values first, then these under a coarser order, then the query: cells are reused, and the result is refined."""
    cached = QueryCache(_store(s, d))
    cached.get_or_compute(DynamicQuery(_PLAIN, {"o_totalprice": 150010.0, "o_orderdate": 820454400000000.0}))
    cached.get_or_compute(DynamicQuery(_PLAIN, _IDEAL))
    out = cached.get_or_compute(DynamicQuery(_Q1, _IDEAL))
    if cached.refinements != 1 or not cached.reused_cells:
        raise AssertionError("neither cells nor the result were reused")
    return out


register("dynamic_cached_ideal", _cached_ideal, SQL["dynamic_fully_orders"])
register("dynamic_rows_first_orders", lambda s, d: dynamic_skyline(GroupStore.build(_orders(s, d), [to("o_totalprice"), to("o_orderdate")], ["o_orderpriority", "o_orderstatus"], buckets=16, precompute=False), DynamicQuery(_Q2)), _dynamic_sql(_Q2))
_LINE_ORDERS = {"l_returnflag": FLAG, "l_linestatus": PoDomain.from_edges(["O", "F"], [("O", "F")])}


def _line_store(s: SparkSession, d: str) -> GroupStore:
    lines = table(s, d, "lineitem").select("l_orderkey", "l_linenumber", "l_quantity", "l_discount", "l_returnflag", "l_linestatus")
    return GroupStore.build(lines, [to("l_quantity", "max"), to("l_discount", "max")], list(_LINE_ORDERS), precompute=False)


def _skips(s: SparkSession, d: str) -> DataFrame:
    """Groups, and whether they fall by their corner."""
    store = _line_store(s, d)
    spec, out = _specification(store, DynamicQuery(_LINE_ORDERS)), None
    for v in visit_levels(store, spec, store.data):
        names = lambda x, skipped: x.join(store.corners, "_group").select(F.col("_v0").alias("flag"), F.col("_v1").alias("status"), F.lit(skipped).alias("skipped"))
        part = names(v.read.select("_group"), False).unionByName(names(v.fallen.select("_group"), True))
        out = part if out is None else out.unionByName(part)
    return out


def _skips_sql() -> str:
    (place_f, mask_f), (place_s, mask_s) = (rank_sql(c, x) for c, x in _LINE_ORDERS.items())
    return f"""WITH r AS (SELECT DISTINCT l_quantity AS q, l_discount AS x, l_returnflag AS flag, l_linestatus AS status, {place_f} AS o0, {mask_f} AS m0, {place_s} AS o1, {mask_s} AS m1 FROM lineitem),
g AS (SELECT flag, status, o0, o1, max(q) AS q, max(x) AS x FROM r GROUP BY ALL)
SELECT flag, status, EXISTS (SELECT 1 FROM r WHERE r.q >= g.q AND r.x >= g.x AND (r.m0 >> g.o0) & 1 = 1 AND (r.m1 >> g.o1) & 1 = 1 AND (r.q <> g.q OR r.x <> g.x OR r.o0 <> g.o0 OR r.o1 <> g.o1)) AS skipped FROM g"""


register("group_skips", _skips, _skips_sql())
register(
    "dynamic_lines_grouped",
    lambda s, d: dynamic_skyline(_line_store(s, d), DynamicQuery(_LINE_ORDERS), "grouped"),
    skyline_sql("SELECT l_orderkey, l_linenumber, l_quantity, l_discount, l_returnflag, l_linestatus FROM lineitem", [("l_quantity", "max"), ("l_discount", "max")], list(_LINE_ORDERS.items()), "l_orderkey, l_linenumber, l_quantity, l_discount, l_returnflag, l_linestatus"),
)

def _vectors(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "embeddings").select("vec_id", "label", *(F.floor(F.element_at("embedding", i).cast("double") * 1000).cast("long").alias(c) for i, c in ((1, "x"), (2, "y"), (3, "z"))))


_VEC = "SELECT vec_id, label, " + ", ".join(f"floor(embedding[{i}]::DOUBLE * 1000)::BIGINT AS {c}" for i, c in ((1, "x"), (2, "y"), (3, "z"))) + " FROM embeddings"
register("dynamic_query_point_embeddings", lambda s, d: query_point_skyline(_vectors(s, d), ["x", "y", "z"], [100, -50, 0]), skyline_sql(_VEC, [("abs(x - 100)", "min"), ("abs(y + 50)", "min"), ("abs(z)", "min")], [], "vec_id, label, x, y, z"))

# experiment data and workloads

register("synthetic_independent", lambda s, d: wl.synthetic(table(s, d, "lineitem"), 2, 2, "independent", 8), wl.sql(2, 2, "independent", 8))
register("synthetic_anticorrelated", lambda s, d: wl.synthetic(table(s, d, "lineitem"), 2, 2, "anti", 8), wl.sql(2, 2, "anti", 8))


def _subset_tests(k: int) -> list[tuple[str, str]]:
    return [(f"(a.m{j} & b.m{j}) = a.m{j}", f"a.m{j} <> b.m{j}") for j in range(1, k + 1)]


def _workload(m: int, k: int, dist: str, h: int) -> Query:
    return lambda s, d: static_skyline(wl.synthetic(table(s, d, "lineitem"), m, k, dist, h), wl.synthetic_spec(m, k, h), "two_phase")


for _name, _m, _k, _dist, _h in (("workload_static_independent", 2, 1, "independent", 4), ("workload_static_anticorrelated", 2, 1, "anti", 4)):
    register(_name, _workload(_m, _k, _dist, _h), skyline_sql("SELECT * FROM (" + wl.sql(_m, _k, _dist, _h) + f") QUALIFY t1 = min(t1) OVER (PARTITION BY t2, m1) AND t2 = min(t2) OVER (PARTITION BY t1, m1)", [("t1", "min"), ("t2", "min")], [("m1", subset_lattice(_h, prefer="subset"))], "t1, t2, m1"))


def _default(m: int, k: int, dist: str, h: int, d: float) -> Query:
    return lambda s, x: static_skyline(wl.synthetic(table(s, x, "lineitem"), m, k, dist, h, d), wl.synthetic_spec(m, k, h, d), "two_phase")


def _paths_sql(domain: PoDomain) -> str:
    """Pairs of values (better or equal, worse)."""
    below = domain.closure()
    return ", ".join(f"({domain.name_of[a]}, {domain.name_of[b]})" for a in range(domain.n) for b in sorted(below[a] | {a}))


def _default_sql(m: int, k: int, dist: str, h: int, d: float) -> str:
    """Groups first, then all rows that are left, by pairs of values that the retained sets relate."""
    ts, ms = [f"t{i}" for i in range(1, m + 1)], [f"m{j}" for j in range(1, k + 1)]
    beats = " AND ".join(f"a.{t} <= b.{t}" for t in ts)
    less = " OR ".join(f"a.{t} < b.{t}" for t in ts)
    same = " AND ".join(f"a.{x} = b.{x}" for x in ms)
    paths = " ".join(f"JOIN c c{j} ON c{j}.y = b.{x}" for j, x in enumerate(ms))
    meet = " AND ".join(f"a.{x} = c{j}.x" for j, x in enumerate(ms))
    differ = " OR ".join(f"a.{x} <> b.{x}" for x in ms)
    return f"""WITH c(x, y) AS (VALUES {_paths_sql(wl.lattice(h, d))}), r AS MATERIALIZED (SELECT *, row_number() OVER () AS nr FROM ({wl.sql(m, k, dist, h, d=d)})),
l AS MATERIALIZED (SELECT * FROM r b WHERE NOT EXISTS (SELECT 1 FROM r a WHERE {same} AND {beats} AND ({less}))),
u AS MATERIALIZED (SELECT DISTINCT {', '.join(ts + ms)} FROM l),
gone AS MATERIALIZED (SELECT DISTINCT b.nr FROM l b {paths} JOIN u a ON {meet} WHERE {beats} AND ({less} OR {differ}))
SELECT {', '.join(ts + ms)} FROM l WHERE nr NOT IN (SELECT nr FROM gone)"""


for _name, _dist in (("workload_static_default", "independent"), ("workload_static_default_anti", "anti")):
    _at = (wl.STATIC["m"], wl.STATIC["k"], _dist, wl.STATIC["h"], wl.STATIC["d"])
    register(_name, _default(*_at), _default_sql(*_at))
for _kind in ("sorted_scan", "branch_bound", "tree_interval", "strata_coarse", "strata_fine"):
    register(f"baseline_default_anti_{_kind}", lambda s, x, kind=_kind: baseline_skyline(wl.synthetic(table(s, x, "lineitem"), 2, 2, "anti", wl.STATIC["h"], wl.STATIC["d"]), wl.synthetic_spec(2, 2, wl.STATIC["h"], wl.STATIC["d"]), kind), SQL["workload_static_default_anti"])


def _dynamic_workload(s: SparkSession, x: str, dist: str, strategy: str, m: int = 3, h: int = 6, d: float = 0.8) -> DataFrame:
    store = GroupStore.build(wl.synthetic(table(s, x, "lineitem"), m, 1, dist, h, d), [to(f"t{i}") for i in range(1, m + 1)], ["m1"], precompute=strategy == "precomputed")
    query = DynamicQuery({"m1": wl.lattice(h, d)})
    return baseline_dynamic(store, query) if strategy == "rebuild" else dynamic_skyline(store, query, strategy)


for _name, _dist in (("independent", "independent"), ("anticorrelated", "anti")):
    for _strategy in ("grouped", "precomputed", "rebuild"):
        register(f"workload_dynamic_{_name}_{_strategy}", lambda s, x, dist=_dist, how=_strategy: _dynamic_workload(s, x, dist, how), _default_sql(3, 1, _dist, 6, 0.8))
for _m, _h, _d in ((2, 6, 0.8), (4, 6, 0.8), (3, 2, 0.8), (3, 8, 0.8), (3, 6, 0.2), (3, 6, 1.0)):
    register(f"workload_dynamic_to{_m}_h{_h}_d{int(10 * _d)}", lambda s, x, m=_m, h=_h, d=_d: _dynamic_workload(s, x, "independent", "precomputed", m, h, d), _default_sql(_m, 1, "independent", _h, _d))

# what users build around

register("top1_in_skyline", lambda s, d: derived.top1(static_skyline(_orders(s, d), SkylineSpec([to("o_totalprice"), to("o_orderdate")])), {"o_totalprice": 2.0}).select("o_orderkey", "o_totalprice"), "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice, o_orderkey LIMIT 1")


def _violations(s: SparkSession, d: str) -> DataFrame:
    """Pairs visited out of order: none by ordinals, some by tree intervals."""
    rows = table(s, d, "part").select("p_retailprice", "p_brand")
    spec = SkylineSpec([to("p_retailprice"), po("p_brand", _layers(BRANDS, 5))])
    one = lambda visit, order: precedence_violations(rows, spec, order).select(F.lit(visit).alias("visit"), "n")
    return one("ordinal", "ordinal").unionByName(one("tree", "tree"))


def _violations_sql() -> str:
    d = _layers(BRANDS, 5)
    t = LabelTable.build(d)
    place, mask = rank_sql("p_brand", d)
    case = lambda at: "CASE p_brand " + " ".join(f"WHEN {quoted(v)} THEN {at(n)}" for v, n in d.node_of.items()) + " END"
    keys = {"ordinal": case(lambda n: t.ordinals[n]), "tree": case(lambda n: t.tree[n][0] + t.n - t.tree[n][1])}
    rows = f"SELECT *, {place} AS o, {mask} AS m, " + ", ".join(f"p_retailprice + {k} AS {v}" for v, k in keys.items()) + " FROM part"
    beats = "a.p_retailprice <= b.p_retailprice AND (a.m >> b.o) & 1 = 1 AND (a.p_retailprice < b.p_retailprice OR a.o <> b.o)"
    return f"WITH r AS ({rows}) " + " UNION ALL ".join(f"SELECT '{v}' AS visit, count(*) AS n FROM r a JOIN r b ON {beats} AND a.{v} >= b.{v}" for v in keys)


register("precedence_violations", _violations, _violations_sql())


def _batches(s: SparkSession, d: str) -> DataFrame:
    """Orders in four batches; the state is the skyline so far."""
    rows, spec, state = _orders(s, d), _orders_spec(), None
    for i in range(4):
        state = merge(state, rows.where(F.col("o_orderkey") % 4 == i), spec)
    return state


register("skyline_batches_stream", _batches, _ORDERS_SQL)
register(
    "skyline_windows_events",
    lambda s, d: windowed(table(s, d, "events").select("event_id", "ts", "value"), SkylineSpec([to("value", "max"), to("ts")]), "ts", "7 days").select("event_id", "value", F.col("window.start").cast("date").alias("week")),
    "WITH e AS (SELECT event_id, value, ts, time_bucket(INTERVAL 7 DAY, ts, TIMESTAMP '1970-01-01') AS w FROM events) SELECT event_id, value, w::DATE AS week FROM (SELECT *, max(value) OVER (PARTITION BY w ORDER BY ts ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS p FROM e) q WHERE (p IS NULL OR value > p OR value = p) AND NOT EXISTS (SELECT 1 FROM e a WHERE a.w = q.w AND a.value >= q.value AND a.ts <= q.ts AND (a.value > q.value OR a.ts < q.ts))",
)
_BAND = [("p_retailprice", "min"), ("p_size", "max")]
register("skyband_k3", lambda s, d: derived.skyband(_part(s, d), _part_spec(), 3).select("p_partkey", "n_dominators"), "WITH r AS (SELECT *, {} AS o, {} AS m FROM part) SELECT p_partkey, n::BIGINT AS n_dominators FROM (SELECT b.p_partkey, (SELECT count(*) FROM r a WHERE a.p_retailprice <= b.p_retailprice AND a.p_size >= b.p_size AND (a.m >> b.o) & 1 = 1 AND (a.p_retailprice <> b.p_retailprice OR a.p_size <> b.p_size OR a.o <> b.o)) AS n FROM r b) WHERE n < 3".format(*rank_sql("p_brand", _layers(BRANDS, 5))))
register("skyline_top_k_by_score", lambda s, d: derived.skyline_top_k(_part(s, d), _part_spec(), 10, F.col("p_retailprice") - F.col("p_size")), f"SELECT * FROM ({_PART_SQL}) ORDER BY p_retailprice - p_size, p_partkey, p_retailprice, p_size, p_brand, p_type LIMIT 10")
_GROUPED = SkylineSpec([to("p_retailprice"), to("p_size", "max")], group_by=("p_type",))
register("skyline_by_type", lambda s, d: static_skyline(_part(s, d), _GROUPED), "SELECT p_partkey, p_retailprice, p_size, p_brand, p_type FROM part b WHERE NOT EXISTS (SELECT 1 FROM part a WHERE a.p_type = b.p_type AND a.p_retailprice <= b.p_retailprice AND a.p_size >= b.p_size AND (a.p_retailprice < b.p_retailprice OR a.p_size > b.p_size))")
