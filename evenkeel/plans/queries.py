"""queries() and their DuckDB SQL for everything but the corpus operators."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import measures as M
from ..functions import sqlapi
from ..functions.keys import h32, unit
from ..operators import baselines, relational, sampling
from ..operators.assign import assign_lpt, assign_round_robin, range_costs
from ..operators.joins import Options, fine_range_join, range_join
from ..operators.routing import route_replicate, route_subset
from ..operators.splitters import MEMBERSHIPS, exact_splits, sample_splits, table_of
from ..sources.tables import load, utc, with_pages
from ..sources.workload import LINEITEM_ID, relation
from ..streaming import streams
from . import workloads as X
from .planner import decide, decision_frame, frame_skew

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def _add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        SQL[name] = sql


# SQL pieces -------------------------------------------------------------------------------------------------------------


def _h(*parts: str) -> str:
    return f"('0x' || substr(md5(concat_ws('|', {', '.join(parts)})), 1, 8))::BIGINT"


_BASE = f"base AS (SELECT concat_ws('|', {', '.join(LINEITEM_ID)}) AS rid, l_partkey AS pay FROM lineitem), nn AS (SELECT count(*) AS n FROM base)"


def _hot(hot: int, rule: str) -> str:
    if hot == 1:
        return "1"
    return f"greatest(1, floor({hot} * {'(n / 500000.0)' if rule == 'linear' else 'sqrt(n / 500000.0)'} + 0.5)::BIGINT)"


def _relation(side: str, hot: int, rule: str, attribute: str = "x") -> str:
    return f"""{side} AS (SELECT rid AS {side}rid, pay AS {side}pay, CASE WHEN row_number() OVER (ORDER BY {_h(f"'{side}{attribute}'", "rid")}, rid) <= {_hot(hot, rule)}
      THEN 1 ELSE 2 + {_h(f"'{side}{attribute}v'", "rid")} % greatest(1, n - 1) END AS {side}x FROM base, nn)"""


def _skewed(name: str) -> str:
    b, p, rule = X.SKEWS[name]
    return f"{_BASE}, {_relation('b', b, rule)}, {_relation('p', p, rule)}"


def _splits(parts: int, source: str = "b", column: str = "bx") -> str:
    return f"""sp AS (SELECT i, {column} AS split FROM (SELECT {column}, row_number() OVER (ORDER BY {column}) - 1 AS rn, count(*) OVER () AS cnt FROM {source} WHERE {column} IS NOT NULL) o
      JOIN (SELECT unnest(range(1, {parts})) AS i) c ON o.rn = (c.i * o.cnt) // {parts})"""


#: Of every key the splits below it and the ranges it may go to.
_LOOKUP = """du AS (SELECT split, count(*) AS c, sum(count(*)) OVER (ORDER BY split)::BIGINT AS upto FROM sp GROUP BY split),
    lk AS (SELECT x, CASE WHEN split = x THEN upto - c ELSE coalesce(upto, 0) END AS lo, CASE WHEN split = x THEN c ELSE 1 END AS span FROM ks ASOF LEFT JOIN du ON ks.x >= du.split)"""


def _routed(name: str, ranges: int, k: int = X.K, sample: str | None = None, source: tuple[str, str] = ("b", "bx")) -> str:
    if not ranges:
        return f"""{_skewed(name)}, rb AS (SELECT brid, bx, bpay, {_h("bx")} % {k} AS pid FROM b), rp AS (SELECT prid, px, ppay, {_h("px")} % {k} AS pid FROM p)"""
    splits = _splits(k * ranges, *source) if sample is None else f"{sample}, {_splits(k * ranges, 'sm')}"
    return f"""{_skewed(name)}, {splits},
    ks AS (SELECT bx AS x FROM b UNION SELECT px FROM p),
    {_LOOKUP},
    rb AS (SELECT brid, bx, bpay, ((lo + floor({_h("'pick17'", "brid")} / 4294967296.0 * span)::BIGINT) % {k}) AS pid FROM b JOIN lk ON bx = x),
    rp AS (SELECT prid, px, ppay, unnest(list_distinct(list_transform(range(0, span), lambda j: (lo + j) % {k}))) AS pid FROM p JOIN lk ON px = x)"""


def _all_loads(k: int = X.K) -> str:
    return f"""ld AS (SELECT e.pid::INT AS pid, coalesce(b.n, 0) AS build_rows, coalesce(p.n, 0) AS probe_rows, coalesce(o.n, 0)::BIGINT AS output_rows,
      (coalesce(b.n, 0) + coalesce(p.n, 0) + coalesce(o.n, 0))::BIGINT AS cost
    FROM (SELECT unnest(range(0, {k})) AS pid) e LEFT JOIN (SELECT pid, count(*) AS n FROM rb GROUP BY pid) b ON b.pid = e.pid
    LEFT JOIN (SELECT pid, count(*) AS n FROM rp GROUP BY pid) p ON p.pid = e.pid
    LEFT JOIN (SELECT q.pid, sum(q.c * w.c) AS n FROM (SELECT pid, bx, count(*) AS c FROM rb GROUP BY pid, bx) q
      JOIN (SELECT pid, px, count(*) AS c FROM rp GROUP BY pid, px) w ON q.pid = w.pid AND q.bx = w.px GROUP BY q.pid) o ON o.pid = e.pid)"""


# Joins ------------------------------------------------------------------------------------------------------------------


def _pair_sql(name: str, how: str = "JOIN", extra: str = "") -> str:
    a, ac, b, bc, (x, y) = X.PAIRS[name]
    right = [c for c in bc.split() if not (x == y and c == y)]
    return f"SELECT {', '.join('a.' + c for c in ac.split())}, {', '.join('b.' + c for c in right)} FROM {a} a {how} {b} b ON a.{x} = b.{y} {extra}"


for _name in X.PAIRS:
    for _method in [*X.METHODS, "adaptive"]:

        def _join(spark, sf_dir, name=_name, method=_method):
            a, b, on = X.pair(spark, sf_dir, name)
            return (X.adaptive if method == "adaptive" else X.METHODS[method])(a, b, on, k=X.K)

        _add(f"join_{_name}_{_method}", _join, _pair_sql(_name))

for _name in X.SKEWS:
    for _method in X.METHODS:
        _add(
            f"skew_{_name}_{_method}",
            lambda spark, sf_dir, name=_name, method=_method: X.skew_join(spark, sf_dir, name, method),
            f"WITH {_skewed(_name)} SELECT bx AS key, count(*) AS n, sum(bpay)::BIGINT AS build_pay, sum(ppay)::BIGINT AS probe_pay FROM b JOIN p ON bx = px GROUP BY bx",
        )

for _name, _base in X.BASELINES.items():

    def _run(spark, sf_dir, base=_base):
        a, b, on = X.pair(spark, sf_dir, "part_lineitem")
        return base(a, b, on).select("p_partkey", "p_brand", "p_size", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber")

    _add(f"baseline_{_name}", _run, _pair_sql("part_lineitem"))

for _name in ("customer_orders", "documents_labels"):
    _a, _ac, _b, _bc, (_x, _y) = X.PAIRS[_name]
    for _how, _join_sql in {"left": "LEFT JOIN", "right": "RIGHT JOIN", "full": "FULL JOIN", "semi": "", "anti": "NOT"}.items():

        def _outer(spark, sf_dir, name=_name, how=_how):
            a, b, on = X.pair(spark, sf_dir, name)
            return fine_range_join(a, b, on, how, X.K, X.FINE)

        if _how in ("semi", "anti"):
            _sql = f"SELECT {', '.join(_ac.split())} FROM {_a} a WHERE {_join_sql} EXISTS (SELECT 1 FROM {_b} b WHERE b.{_y} = a.{_x})"
        else:
            _sql = _pair_sql(_name, _join_sql)
            if _x == _y:
                _sql = _sql.replace(f"a.{_x},", f"coalesce(a.{_x}, b.{_y}) AS {_x},", 1)
        _add(f"{_how}_fine_{_name}", _outer, _sql)


def send_all_duplicates(spark, sf_dir):
    """A control: rows of the plain join, and of the redundant one."""
    b, p = X.skewed(spark, sf_dir, 10000, 10, "product")
    table = exact_splits(b, "bx", X.K * X.FINE, "upper", X.K)
    twice = baselines.send_all_join(b, p, [("bx", "px")], table).groupBy().agg(F.count("*").alias("redundant"))
    return b.join(p, F.col("bx") == F.col("px")).groupBy().agg(F.count("*").alias("plain")).join(F.broadcast(twice)).select("plain", (F.col("redundant") > F.col("plain")).alias("repeats_answers"))


_add("send_all_duplicates", send_all_duplicates, f"WITH {_skewed('product_10k_10')} SELECT count(*) AS plain, true AS repeats_answers FROM b JOIN p ON bx = px")


def residual_join(spark, sf_dir):
    a, b, on = X.pair(spark, sf_dir, "part_lineitem")
    return range_join(a, b, on, Options(k=X.K, ranges=X.FINE, residual=F.col("l_suppkey") > 20 * F.col("p_size")))


_add("join_residual_condition", residual_join, _pair_sql("part_lineitem", extra="AND b.l_suppkey > 20 * a.p_size"))


FEW = 4
_PLANS: dict[str, Callable] = {
    "hash": lambda a, b, on, **o: X.METHODS["hash"](a, b, on, k=X.K, **o),
    "fine": lambda a, b, on, **o: fine_range_join(a, b, on, k=X.K, ranges_per_proc=FEW, **o),
    "adaptive": lambda a, b, on, **o: X.adaptive_skew_join(a, b, on, k=X.K, ranges=FEW, **o)[0],
}


def _mixed(spark, sf_dir, kind):
    if kind == "int_long":
        return load(spark, sf_dir, "part").select("p_partkey", "p_size"), load(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey"), [("p_size", "s_suppkey")]
    if kind == "double_int":
        return load(spark, sf_dir, "lineitem").select(*LINEITEM_ID, "l_quantity"), load(spark, sf_dir, "nation").select("n_nationkey", "n_name"), [("l_quantity", "n_nationkey")]
    if kind == "text_long":
        return load(spark, sf_dir, "customer").select(F.col("c_custkey").cast("string").alias("key"), "c_nationkey"), load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), [("key", "o_custkey")]
    # columns named as routing columns are, one of them the key
    events = load(spark, sf_dir, "events").select("event_id", F.col("user_id").alias("pid"), F.col("event_type").alias("_found"))
    return events, load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("pid"), F.col("c_nationkey").alias("range_id")), ["pid"]


_MIXED_SQL = {
    "int_long": "SELECT p_partkey, p_size, s_suppkey, s_nationkey FROM part JOIN supplier ON p_size = s_suppkey",
    "double_int": f"SELECT {', '.join(LINEITEM_ID)}, l_quantity, n_nationkey, n_name FROM lineitem JOIN nation ON l_quantity = n_nationkey",
    "text_long": "SELECT c_custkey::VARCHAR AS key, c_nationkey, o_orderkey, o_custkey FROM customer JOIN orders ON c_custkey = o_custkey",
    "pid_column": "SELECT event_id, user_id AS pid, event_type AS _found, c_nationkey AS range_id FROM events JOIN customer ON user_id = c_custkey",
}
_FURTHER = "o_totalprice > 20 * c_acctbal"
_CUSTOMERS = _pair_sql("customer_orders").split(" FROM ")[0] + ", c_acctbal, o_totalprice FROM customer a {} orders b ON c_custkey = o_custkey AND " + _FURTHER
for _plan, _call in _PLANS.items():
    for _kind, _sql in _MIXED_SQL.items():
        _add(f"join_{_kind if _kind == 'pid_column' else 'mixed_' + _kind}_{_plan}", lambda spark, sf_dir, kind=_kind, call=_call: call(*_mixed(spark, sf_dir, kind)), _sql)
    for _how, _type in {"inner": "JOIN", "left": "LEFT JOIN", "right": "RIGHT JOIN", "full": "FULL JOIN", "semi": "", "anti": "NOT"}.items():

        def _further(spark, sf_dir, call=_call, how=_how):
            a, b, on = X.pair(spark, sf_dir, "customer_orders")
            a, b = (load(spark, sf_dir, t).select(*df.columns, c) for t, df, c in (("customer", a, "c_acctbal"), ("orders", b, "o_totalprice")))
            return call(a, b, on, how=how, residual=F.col("o_totalprice") > 20 * F.col("c_acctbal"))

        _exists = f"SELECT c_custkey, c_nationkey, c_mktsegment, c_acctbal FROM customer WHERE {_type} EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND {_FURTHER})"
        _add(f"{_how}_residual_{_plan}", _further, _exists if _how in ("semi", "anti") else _CUSTOMERS.format(_type))


def equal_names(spark, sf_dir):
    """Both sides' columns of one name stay, as in Spark's own joins; toDF tells them apart."""
    lines = load(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.count("*").alias("n"), F.max("l_quantity").alias("o_totalprice"))
    out = fine_range_join(load(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice"), lines, [("o_orderkey", "l_orderkey")], k=8, ranges_per_proc=FEW, residual=lambda o, l: o("o_totalprice") > 1000 * l("o_totalprice"))
    return out.toDF("o_orderkey", "price", "l_orderkey", "n", "quantity")


_add("join_equal_names", equal_names, "SELECT o_orderkey, o_totalprice AS price, l_orderkey, n, quantity FROM orders JOIN (SELECT l_orderkey, count(*) AS n, max(l_quantity) AS quantity FROM lineitem GROUP BY 1) ON o_orderkey = l_orderkey AND o_totalprice > 1000 * quantity")
_add("join_scheduler", lambda spark, sf_dir: (lambda a, b, on: fine_range_join(a, b, on, k=X.K, ranges_per_proc=FEW, assign=lambda costs, k: [i * k // len(costs) for i in range(len(costs))]))(*X.pair(spark, sf_dir, "part_lineitem")), _pair_sql("part_lineitem"))


def composite_join(spark, sf_dir):
    a = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_quantity")
    b = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_extendedprice")
    return fine_range_join(a, b, ["l_orderkey", "l_linenumber"], k=X.K, ranges_per_proc=FEW)


_add("join_composite_key", composite_join, "SELECT a.l_orderkey, a.l_linenumber, a.l_quantity, b.l_extendedprice FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_linenumber = b.l_linenumber")


def chained_join(spark, sf_dir):
    """Three tables, each join routed for itself."""
    a, b, on = X.pair(spark, sf_dir, "customer_orders")
    first = X.adaptive(a, b, on)
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_quantity")
    return fine_range_join(first, lines, [("o_orderkey", "l_orderkey")], k=X.K, ranges_per_proc=FEW).groupBy("c_mktsegment").agg(F.count("*").alias("n"), F.sum("l_quantity").cast("long").alias("quantity"))


_add("join_chained", chained_join, "SELECT c_mktsegment, count(*) AS n, sum(l_quantity)::BIGINT AS quantity FROM customer JOIN orders ON c_custkey = o_custkey JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
_add(
    "join_string_key",
    lambda spark, sf_dir: fine_range_join(load(spark, sf_dir, "documents").select("lang", "n_chars"), load(spark, sf_dir, "documents").groupBy("lang").agg(F.count("*").alias("docs")), ["lang"], k=8, ranges_per_proc=FEW).groupBy("lang", "docs").agg(F.sum("n_chars").alias("chars")),
    "SELECT d.lang, g.docs, sum(n_chars)::BIGINT AS chars FROM documents d JOIN (SELECT lang, count(*) AS docs FROM documents GROUP BY lang) g ON d.lang = g.lang GROUP BY 1, 2",
)
_add(
    "join_timestamp_key",
    lambda spark, sf_dir: fine_range_join(load(spark, sf_dir, "orders").select("o_orderdate", "o_orderkey"), load(spark, sf_dir, "lineitem").groupBy("l_shipdate").agg(F.count("*").alias("n")), [("o_orderdate", "l_shipdate")], k=8, ranges_per_proc=FEW).select("o_orderkey", "n"),
    "SELECT o_orderkey, n FROM orders JOIN (SELECT l_shipdate, count(*) AS n FROM lineitem GROUP BY 1) ON o_orderdate = l_shipdate",
)

# Generator, vectors, examples --------------------------------------------------------------------------------------------

_add("scalar_skew_relation", lambda spark, sf_dir: X.skewed(spark, sf_dir, 10000, 10, "linear")[0], f"WITH {_BASE}, {_relation('b', 10000, 'linear')} SELECT brid, bpay, bx FROM b")
_add(
    "scalar_skew_counts",
    lambda spark, sf_dir: X.skewed(spark, sf_dir, 50000, 1000, "linear")[0].groupBy((F.col("bx") == 1).alias("hot")).agg(F.count("*").alias("n"), F.sum("bpay").alias("pay")),
    f"WITH {_BASE}, {_relation('b', 50000, 'linear')} SELECT bx = 1 AS hot, count(*) AS n, sum(bpay)::BIGINT AS pay FROM b GROUP BY 1",
)
_add(
    "scalar_skew_padded",
    lambda spark, sf_dir: relation(spark, sf_dir, "w", {"x10": 10, "x100": 100}, padded=True).groupBy(F.length("pad").alias("pad_bytes")).agg(F.count("*").alias("n"), F.sum((F.col("x10") == 1).cast("int")).alias("hot10"), F.sum((F.col("x100") == 1).cast("int")).alias("hot100")),
    "SELECT 76 AS pad_bytes, count(*) AS n, 10 AS hot10, 100 AS hot100 FROM lineitem",
)


def _vector(table, spark: SparkSession) -> DataFrame:
    kind = "long" if all(isinstance(s, int) for s in table.splits) else "string"
    return spark.createDataFrame([(i + 1, s) for i, s in enumerate(table.splits)], f"i long, split {kind}")


for _t, _c in (("lineitem", "l_partkey"), ("orders", "o_custkey"), ("lineitem", "l_suppkey"), ("documents", "lang"), ("labels", "quality"), ("conversations", "role"), ("customer", "c_nationkey")):
    _add(f"exact_splits_{_t}_{_c}", lambda spark, sf_dir, t=_t, c=_c: _vector(exact_splits(load(spark, sf_dir, t), c, 24), spark), f"WITH {_splits(24, _t, _c)} SELECT i, split FROM sp")
_add("exact_splits_skewed", lambda spark, sf_dir: _vector(exact_splits(X.skewed(spark, sf_dir, 50000, 1, "linear")[0], "bx", 60), spark), f"WITH {_BASE}, {_relation('b', 50000, 'linear')}, {_splits(60)} SELECT i, split FROM sp")

_SAMPLED = f"sm AS (SELECT bx FROM b WHERE {_h(chr(39) + 'sample' + chr(39), 'brid')} < {int(X.SHARE * (1 << 32))})"


def _sampled(b: DataFrame, share: float = X.SHARE) -> list:
    return sorted(r[0] for r in sampling.hashed_sample(b, "bx", share, "sample", ["brid"]).collect())


_add("systematic_sample_splits", lambda spark, sf_dir: _vector(sample_splits(_sampled(X.skewed(spark, sf_dir, 50000, 1, "linear")[0]), 60), spark), f"WITH {_BASE}, {_relation('b', 50000, 'linear')}, {_SAMPLED}, {_splits(60, 'sm')} SELECT i, split FROM sp")

_EXAMPLES = {"even_cut": ([1, 1, 1, 2, 3, 4, 5, 6], 2, 3), "spanning_key": ([1] * 6 + [2, 3], 2, 1), "weights": ([1, 2, 3] + [4] * 8 + [6], 3, 4)}


def example_weights(spark, sf_dir):
    rows = [(name, mode, r, round(p, 6)) for name, (values, parts, v) in _EXAMPLES.items() for mode in MEMBERSHIPS for r, p in sample_splits(values, parts, mode).candidates(v).items()]
    return spark.createDataFrame(rows, "example string, mode string, range_id int, share double")


_add(
    "example_weights",
    example_weights,
    """SELECT * FROM (VALUES ('even_cut', 'lower', 1, 1.0::DOUBLE), ('even_cut', 'upper', 0, 1.0), ('even_cut', 'closed', 0, 0.5), ('even_cut', 'closed', 1, 0.5), ('even_cut', 'weighted', 1, 1.0),
    ('spanning_key', 'lower', 1, 1.0), ('spanning_key', 'upper', 0, 1.0), ('spanning_key', 'closed', 0, 0.5), ('spanning_key', 'closed', 1, 0.5), ('spanning_key', 'weighted', 0, 0.666667), ('spanning_key', 'weighted', 1, 0.333333),
    ('weights', 'lower', 2, 1.0), ('weights', 'upper', 0, 0.5), ('weights', 'upper', 1, 0.5), ('weights', 'closed', 0, 0.333333), ('weights', 'closed', 1, 0.333333), ('weights', 'closed', 2, 0.333333),
    ('weights', 'weighted', 0, 0.125), ('weights', 'weighted', 1, 0.5), ('weights', 'weighted', 2, 0.375)) t(example, mode, range_id, share)""",
)
_add("example_splits", lambda spark, sf_dir: spark.createDataFrame([(n, i, s) for n, (v, p, _) in _EXAMPLES.items() for i, s in enumerate(sample_splits(v, p).splits)], "example string, i int, split int"), "SELECT * FROM (VALUES ('even_cut', 0, 3), ('spanning_key', 0, 1), ('weights', 0, 4), ('weights', 1, 4)) t(example, i, split)")


def _table1(spark) -> tuple[DataFrame, DataFrame]:
    return spark.createDataFrame([(1, 3), (2, 3), (3, 3), (4, 3)], "a int, r int"), spark.createDataFrame([(1, 1), (2, 2), (3, 3), (4, 4), (4, 5)], "b int, s int")


_add("example_table1_routing", lambda spark, sf_dir: route_replicate(_table1(spark)[1], ["s"], table_of([3], "closed").with_assignment([0, 1], 2)).select("s", "pid"), "SELECT * FROM (VALUES (1, 0), (2, 0), (3, 0), (3, 1), (4, 1), (5, 1)) t(s, pid)")
_add("example_table1_join", lambda spark, sf_dir: range_join(*_table1(spark), [("r", "s")], Options(k=2), table=table_of([3], "closed").with_assignment([0, 1], 2)), "SELECT a, 3 AS r, 3 AS b, 3 AS s FROM (VALUES (1), (2), (3), (4)) t(a)")


def example_fine_ranges(spark, sf_dir):
    """Two 10,000-row relations with 1,000 hot rows each on ten processors: largest output of one, few against many ranges."""
    base = spark.range(10_000).select(F.when(F.col("id") < 1000, 1).otherwise(F.col("id") + 1000).cast("long").alias("x"), F.col("id").alias("rid"))
    b, p = base.select(F.col("x").alias("bx"), F.col("rid").alias("brid")), base.select(F.when(F.col("x") == 1, 1).otherwise(-F.col("x")).alias("px"), F.col("rid").alias("prid"))
    out = []
    for ranges in (1, 100):
        table = exact_splits(b, "bx", 10 * ranges, "upper", 10)
        found = M.output_load(route_subset(b, ["bx"], table, row_id=["brid"]), route_replicate(p, ["px"], table), "bx", "px")
        out.append(found.agg(F.lit(ranges).alias("ranges_per_processor"), F.count("*").alias("processors"), F.sum("output_rows").alias("rows")))
    return out[0].unionByName(out[1])


_add("example_fine_ranges", example_fine_ranges, "SELECT * FROM (VALUES (1, 1, 1000000), (100, 10, 1000000)) t(ranges_per_processor, processors, rows)")
_add("assign_round_robin", lambda spark, sf_dir: spark.createDataFrame([(i, p) for i, p in enumerate(assign_round_robin(1800, 30))], "range_id int, pid int"), "SELECT i::INT AS range_id, (i % 30)::INT AS pid FROM (SELECT unnest(range(0, 1800)) AS i)")
_add("assign_lpt", lambda spark, sf_dir: spark.createDataFrame([(i, p) for i, p in enumerate(assign_lpt([7.0, 5.0, 4.0, 3.0, 1.0], 2))], "range_id int, pid int"), "SELECT * FROM (VALUES (0, 0), (1, 1), (2, 1), (3, 0), (4, 1)) t(range_id, pid)")
_add("buffer_pages", lambda spark, sf_dir: spark.createDataFrame([(n, M.buffer_pages(30, 50, n)) for n in (1, 2)], "levels int, pages int"), "SELECT * FROM (VALUES (1, 1500), (2, 30)) t(levels, pages)")

# Measures -----------------------------------------------------------------------------------------------------------------

_VARIANTS = {"hash": 0, "even": 1, "fine": X.FINE}
for _join_name in X.SKEWS:
    for _v, _r in _VARIANTS.items():
        _add(f"loads_{_join_name}_{_v}", lambda spark, sf_dir, n=_join_name, r=_r: X.all_loads(spark, sf_dir, n, r), f"WITH {_routed(_join_name, _r)}, {_all_loads()} SELECT pid, build_rows, probe_rows, output_rows, cost FROM ld")
for _v, _r in _VARIANTS.items():
    _n = "product_10k_10"
    _with = f"WITH {_routed(_n, _r)}"
    _add(f"build_load_{_v}", lambda spark, sf_dir, r=_r: M.build_load(X.routed(spark, sf_dir, _n, r)[0]), f"{_with} SELECT pid::INT AS pid, count(*) AS build_rows FROM rb GROUP BY pid")
    _add(f"probe_load_{_v}", lambda spark, sf_dir, r=_r: M.probe_load(X.routed(spark, sf_dir, _n, r)[1]), f"{_with} SELECT pid::INT AS pid, count(*) AS probe_rows FROM rp GROUP BY pid")
    _add(f"output_load_{_v}", lambda spark, sf_dir, r=_r: M.output_load(*X.routed(spark, sf_dir, _n, r)[:2], "bx", "px"), f"{_with}, {_all_loads()} SELECT pid, output_rows FROM ld WHERE output_rows > 0")
    _add(f"makespan_{_v}", lambda spark, sf_dir, r=_r: M.makespan(X.all_loads(spark, sf_dir, _n, r)), f"{_with}, {_all_loads()} SELECT max(cost) AS makespan, round(avg(cost), 3) AS mean_cost FROM ld")
    _add(f"imbalance_{_v}", lambda spark, sf_dir, r=_r: M.imbalance(X.all_loads(spark, sf_dir, _n, r)), f"{_with}, {_all_loads()} SELECT max(cost) AS most, min(cost) AS least, round(max(cost) / avg(cost), 6) AS max_over_mean, round(max(cost) / nullif(min(cost), 0), 6) AS max_over_min, round(100 * (max(cost) - min(cost)) / nullif(min(cost), 0), 6) AS spread_percent FROM ld")
    _add(f"hot_spread_{_v}", lambda spark, sf_dir, r=_r: M.hot_spread(X.routed(spark, sf_dir, _n, r)[0], "bx", 1), f"{_with} SELECT pid::INT AS pid, count(*) AS hot_rows FROM rb WHERE bx = 1 GROUP BY pid")
    _add(f"replication_{_v}", lambda spark, sf_dir, r=_r: M.replication(X.routed(spark, sf_dir, _n, r)[1], load(spark, sf_dir, "lineitem").count()), f"{_with} SELECT count(*) AS routed_rows, count(*) - (SELECT n FROM nn) AS extra_rows FROM rp")
    _add(f"bucket_count_{_v}", lambda spark, sf_dir, r=_r: M.bucket_count(X.routed(spark, sf_dir, _n, r)[0], 1500), f"{_with} SELECT pid::INT AS pid, ceil(count(*) / 1500.0)::BIGINT AS buckets, greatest(0, count(*) - 1500)::BIGINT AS spooled_rows FROM rb GROUP BY pid")
    _add(f"fits_memory_{_v}", lambda spark, sf_dir, r=_r: M.fits_memory(X.routed(spark, sf_dir, _n, r)[0], "bx", 3000), f"{_with} SELECT max(c) AS hot_rows, max(c) <= 3000 AS fits FROM (SELECT count(*) AS c FROM rb GROUP BY pid, bx)")
    _add(f"selectivity_{_v}", lambda spark, sf_dir, r=_r: M.selectivity(X.all_loads(spark, sf_dir, _n, r)), f"{_with}, {_all_loads()} SELECT pid, round(output_rows / (build_rows::DOUBLE * probe_rows), 12) AS selectivity FROM ld WHERE build_rows > 0 AND probe_rows > 0")


def split_error(spark, sf_dir):
    """How far a sampled vector's ranges are from even, on an unskewed key."""
    b = X.skewed(spark, sf_dir, 1, 1, "linear")[0]
    return M.split_error(b, "bx", sample_splits(_sampled(b), 30, "lower"))


_add(
    "split_error",
    split_error,
    f"""WITH {_BASE}, {_relation('b', 1, 'linear')}, {_SAMPLED}, {_splits(30, 'sm')}, ks AS (SELECT DISTINCT bx FROM b),
    lk AS (SELECT bx, count(*) FILTER (split <= bx) AS r FROM ks, sp GROUP BY bx), sz AS (SELECT r, count(*) AS c FROM b JOIN lk ON b.bx = lk.bx GROUP BY r)
    SELECT round(max(abs(coalesce(c, 0) - (SELECT n FROM nn) / 30.0)), 6) AS largest_deviation FROM (SELECT unnest(range(0, 30)) AS e) LEFT JOIN sz ON r = e""",
)


def estimate_error(spark, sf_dir):
    """Relative error of estimated costs by processor, uniform against joint output estimates."""
    b, p = X.skewed(spark, sf_dir, *X.SKEWS["product_10k_10"])
    s, n = _sampled(b), load(spark, sf_dir, "lineitem").count()
    q = sorted(r[0] for r in sampling.hashed_sample(p, "px", X.SHARE, "sample", ["prid"]).collect())
    table = sample_splits(s, X.K * X.FINE, "upper", X.K)
    exact = M.loads(route_subset(b, ["bx"], table), route_replicate(p, ["px"], table), "bx", "px", X.K)
    out = [M.estimate_error(spark, range_costs(s, q, table, n, n, kind), exact, table).agg(F.lit(kind).alias("estimate"), F.round(F.avg("error"), 4).alias("mean_error")) for kind in ("uniform", "joint")]
    return out[0].unionByName(out[1])


_add("estimate_error", estimate_error)
_add(
    "self_join_size",
    lambda spark, sf_dir: M.self_join_size(load(spark, sf_dir, "documents"), "lang"),
    "SELECT sum(n * n)::BIGINT AS pairs, sum(n)::BIGINT AS rows, max(n) AS largest FROM (SELECT count(*) AS n FROM documents GROUP BY lang)",
)
_add(
    "natural_skew_labels",
    lambda spark, sf_dir: M.self_join_size(load(spark, sf_dir, "labels"), "quality").unionByName(M.self_join_size(load(spark, sf_dir, "conversations"), "role")),
    "SELECT sum(n * n)::BIGINT AS pairs, sum(n)::BIGINT AS rows, max(n) AS largest FROM (SELECT count(*) AS n FROM labels GROUP BY quality) UNION ALL SELECT sum(n * n)::BIGINT, sum(n)::BIGINT, max(n) FROM (SELECT count(*) AS n FROM conversations GROUP BY role)",
)
_add(
    "product_blow_up",
    lambda spark, sf_dir: M.output_load(*(r.withColumn("pid", F.lit(0)) for r in X.skewed(spark, sf_dir, 10000, 10000, "product")), "bx", "px").select("output_rows"),
    f"WITH {_BASE}, {_relation('b', 10000, 'product')}, {_relation('p', 10000, 'product')} SELECT count(*) AS output_rows FROM b JOIN p ON bx = px",
)

_add("imbalance_building_fine", lambda spark, sf_dir: M.imbalance(X.all_loads(spark, sf_dir, "build_x20k", X.FINE), "build_rows"), f"WITH {_routed('build_x20k', X.FINE)}, {_all_loads()} SELECT max(build_rows) AS most, min(build_rows) AS least, round(max(build_rows) / avg(build_rows), 6) AS max_over_mean, round(max(build_rows) / nullif(min(build_rows), 0), 6) AS max_over_min, round(100 * (max(build_rows) - min(build_rows)) / nullif(min(build_rows), 0), 6) AS spread_percent FROM ld")
for _reading, _sides in {"x10k": (10000, 10, "product"), "x1k": (1000, 10, "product")}.items():  # the two readings of the published spread
    X.SKEWS.setdefault(f"spread_{_reading}_10", _sides)
    for _c in ("build_rows", "cost"):
        _add(f"imbalance_{_reading}_10_{_c}", lambda spark, sf_dir, n=f"spread_{_reading}_10", c=_c: M.imbalance(X.all_loads(spark, sf_dir, n, X.FINE), c), f"WITH {_routed(f'spread_{_reading}_10', X.FINE)}, {_all_loads()} SELECT max({_c}) AS most, min({_c}) AS least, round(max({_c}) / avg({_c}), 6) AS max_over_mean, round(max({_c}) / nullif(min({_c}), 0), 6) AS max_over_min, round(100 * (max({_c}) - min({_c})) / nullif(min({_c}), 0), 6) AS spread_percent FROM ld")
_add("loads_probe_vector", lambda spark, sf_dir: X.probe_vector_loads(spark, sf_dir, "probe_x20k", X.FINE), f"WITH {_routed('probe_x20k', X.FINE, source=('p', 'px'))}, {_all_loads()} SELECT pid, build_rows, probe_rows, output_rows, cost FROM ld")
def sized_join(spark, sf_dir):
    """The smaller side builds, the skewed larger side gives the splits."""
    out, decision = X.adaptive_skew_join(*X.sized_sides(spark, sf_dir), [("s_suppkey", "ref")], k=X.K, ranges=X.FINE)
    return out.groupBy("s_nationkey").agg(F.count("*").alias("n"), F.sum("ppay").alias("pay")).withColumn("cut_from", F.lit(decision.balance))


_add("join_different_sizes", sized_join, f"""WITH {_BASE}, {_relation('p', 50000, 'linear')}, s AS (SELECT count(*) AS m FROM supplier)
  SELECT s_nationkey, count(*) AS n, sum(ppay)::BIGINT AS pay, 'probe' AS cut_from FROM supplier JOIN (SELECT CASE WHEN px = 1 THEN 1 ELSE px % m END AS ref, ppay FROM p, s) ON s_suppkey = ref GROUP BY 1""")

# Sweeps: shape of the published tables in exact loads -----------------------------------------------------------------------


def fine_ranges_sweep(spark, sf_dir, name="product_10k_10"):
    out, sides = None, X.stored(spark, sf_dir, name)
    for v in X.SWEEP:
        one = M.makespan(X.all_loads(spark, sf_dir, name, v, sides=sides)).withColumn("ranges", F.lit(v))
        out = one if out is None else out.unionByName(one)
    return out


X.SKEWS["sweep_10k_100"] = (10000, 100, "product")  # the sweep's second reading
for _name, _of in (("fine_ranges_sweep", "product_10k_10"), ("fine_ranges_sweep_10k_100", "sweep_10k_100")):
    _add(_name, lambda spark, sf_dir, n=_of: fine_ranges_sweep(spark, sf_dir, n), " UNION ALL ".join(f"(WITH {_routed(_of, v)}, {_all_loads()} SELECT max(cost) AS makespan, round(avg(cost), 3) AS mean_cost, {v} AS ranges FROM ld)" for v in X.SWEEP))


def sample_size_sweep(spark, sf_dir):
    b, p = X.stored(spark, sf_dir, "product_10k_10")
    out = None
    for share in X.SHARES:
        table = sample_splits(_sampled(b, share), X.K * X.FINE, "upper", X.K)
        one = M.makespan(M.loads(route_subset(b, ["bx"], table, row_id=["brid"]), route_replicate(p, ["px"], table), "bx", "px", X.K)).withColumn("share", F.lit(share))
        out = one if out is None else out.unionByName(one)
    return out


def _sampled_sql(share: float) -> str:
    return f"sm AS (SELECT bx FROM b WHERE {_h(chr(39) + 'sample' + chr(39), 'brid')} < {int(share * (1 << 32))})"


_add("sample_size_sweep", sample_size_sweep, " UNION ALL ".join(f"(WITH {_routed('product_10k_10', X.FINE, sample=_sampled_sql(s))}, {_all_loads()} SELECT max(cost) AS makespan, round(avg(cost), 3) AS mean_cost, {s}::DOUBLE AS share FROM ld)" for s in X.SHARES))

# Samples and the choice -----------------------------------------------------------------------------------------------------

_GENERATED = [n for n in X.SKEWS if not n.startswith(("spread_", "sweep_"))]
_CHOICES = {
    "supplier_lineitem": (("supplier", "s_suppkey", ["s_suppkey"]), ("lineitem", "l_suppkey", list(LINEITEM_ID))),
    "customer_events": (("customer", "c_custkey", ["c_custkey"]), ("events", "user_id", ["event_id"])),
    "documents_labels": (("documents", "doc_id", ["doc_id"]), ("labels", "doc_id", ["doc_id"])),
    "orders_lineitem": (("orders", "o_orderkey", ["o_orderkey"]), ("lineitem", "l_orderkey", list(LINEITEM_ID))),
    "customer_orders": (("customer", "c_custkey", ["c_custkey"]), ("orders", "o_custkey", ["o_orderkey"])),
    "part_lineitem": (("part", "p_partkey", ["p_partkey"]), ("lineitem", "l_partkey", list(LINEITEM_ID))),
    "supplier_customer_nation": (("supplier", "s_nationkey", ["s_suppkey"]), ("customer", "c_nationkey", ["c_custkey"])),
    "documents_lang": (("documents", "lang", ["doc_id"]), ("documents", "lang", ["doc_id"])),
    "labels_quality": (("labels", "quality", ["doc_id"]), ("labels", "toxic", ["doc_id"])),
}
_BOUND = int(0.1 * (1 << 32))


def _choice_sides(spark, sf_dir, name, sides=None):
    if name.startswith("skew_"):
        b, p = sides or X.skewed(spark, sf_dir, *X.SKEWS[name[5:]])
        return (b, "bx", ["brid"]), (p, "px", ["prid"])
    return tuple((load(spark, sf_dir, t), c, ids) for t, c, ids in _CHOICES[name])


def decided(spark, sf_dir, name, rule, sides=None):
    found = [frame_skew(sampling.hashed_sample(df, on, 0.1, "pilot", ids), df.count()) for df, on, ids in _choice_sides(spark, sf_dir, name, sides)]
    return decide(*found, k=X.K, rule=rule, threshold=0.15)


def choose(spark, sf_dir, name, rule):
    out = decision_frame(decided(spark, sf_dir, name, rule), spark)
    return out.select("rule", "left_samples", "left_repeats", "right_samples", "right_repeats", "method", "build_side", "balance")


def _choice_sql(name: str, rule: str) -> str:
    if name.startswith("skew_"):
        before, (l, r) = f"{_skewed(name[5:])}, ", (("b", "bx", "brid"), ("p", "px", "prid"))
    else:
        before, (l, r) = "", ((t, c, ", ".join(i)) for t, c, i in _CHOICES[name])
    parts = []
    for side, (t, c, ids) in (("l", l), ("r", r)):
        parts.append(f"""{side}c AS (SELECT {c} AS x, count(*) AS m FROM {t} WHERE {_h("'pilot'", ids)} < {_BOUND} GROUP BY 1),
        {side}s AS (SELECT (SELECT count(*) FROM {t}) AS n, sum(m)::BIGINT AS s, count(*) AS d, count(*) FILTER (m = 1) AS f1, count(*) FILTER (m = 2) AS f2, max(m) AS top FROM {side}c),
        {side}v AS (SELECT *, greatest(1.0, least(n::DOUBLE, d + f1 * (f1 - 1) / (2.0 * (f2 + 1)))) AS v FROM {side}s),
        {side}e AS (SELECT *, s - d AS rep, s - v * (1 - pow(1 - 1 / v, s)) AS ex FROM {side}v),
        {side} AS (SELECT *, {f"rep > 0.15 * s" if rule == "repeats" else f"rep - ex > 3 * sqrt(greatest(ex, 1.0)) OR top / s::DOUBLE > 2 / {X.K}.0"} AS hot, {"rep" if rule == "repeats" else "rep - ex"} AS how_much FROM {side}e)""")
    return f"""WITH {before}{parts[0]}, {parts[1]},
    w AS (SELECT l.s AS left_samples, l.rep AS left_repeats, r.s AS right_samples, r.rep AS right_repeats, NOT (l.hot OR r.hot) AS plain,
      CASE WHEN l.n <= r.n THEN 'left' ELSE 'right' END AS smaller,
      CASE WHEN l.how_much > r.how_much THEN 'left' WHEN r.how_much > l.how_much THEN 'right' WHEN l.n <= r.n THEN 'left' ELSE 'right' END AS worse,
      greatest(l.n, r.n) > 4.0 * greatest(1, least(l.n, r.n)) AS far FROM l, r)
    SELECT '{rule}' AS rule, left_samples, left_repeats, right_samples, right_repeats, CASE WHEN plain THEN 'hash' ELSE 'fine' END AS method,
      CASE WHEN plain OR (far AND worse <> smaller) THEN smaller ELSE worse END AS build_side, CASE WHEN NOT plain AND far AND worse <> smaller THEN 'probe' ELSE 'build' END AS balance FROM w"""


for _name in [*_CHOICES, *(f"skew_{n}" for n in _GENERATED)]:
    for _rule in ("excess", "repeats"):
        _add(f"choose_plan_{_name}_{_rule}", lambda spark, sf_dir, n=_name, r=_rule: choose(spark, sf_dir, n, r), _choice_sql(_name, _rule))



def _regret_sql(name: str) -> str:
    turned = f"""WITH {_skewed(name)}, {_splits(X.K * X.FINE, 'p', 'px')}, ks AS (SELECT bx AS x FROM b UNION SELECT px FROM p), {_LOOKUP},
    rb AS (SELECT px AS bx, ((lo + floor({_h("'pick17'", "prid")} / 4294967296.0 * span)::BIGINT) % {X.K}) AS pid FROM p JOIN lk ON px = x),
    rp AS (SELECT bx AS px, unnest(list_distinct(list_transform(range(0, span), lambda j: (lo + j) % {X.K}))) AS pid FROM b JOIN lk ON bx = x), {_all_loads()}"""
    return f"""SELECT '{name}' AS workload, method AS chosen, build_side, h AS hash, l AS fine_left, r AS fine_right,
    round((CASE WHEN method = 'hash' THEN h WHEN build_side = 'left' THEN l ELSE r END) / least(h, l, r), 4) AS regret
    FROM ({_choice_sql('skew_' + name, 'excess')}) c, (WITH {_routed(name, 0)}, {_all_loads()} SELECT max(cost) AS h FROM ld) x,
    (WITH {_routed(name, X.FINE)}, {_all_loads()} SELECT max(cost) AS l FROM ld) y, ({turned} SELECT max(cost) AS r FROM ld) z"""


def choice_regret(spark, sf_dir, name):
    sides = X.stored(spark, sf_dir, name)
    return X.choice_regret(spark, sf_dir, name, decided(spark, sf_dir, f"skew_{name}", "excess", sides), sides)


for _name in _GENERATED:
    _add(f"choice_regret_{_name}", lambda spark, sf_dir, n=_name: choice_regret(spark, sf_dir, n), _regret_sql(_name))

_BUILDS = [n for n in X.SKEWS if n.startswith("build_")]
for _name in _BUILDS:
    for _method, _r in (("hash", 0), ("even", 1), ("fine", X.FINE)):
        _add(f"feasible_{_name}_{_method}", lambda spark, sf_dir, n=_name, m=_method: X.feasibility(spark, sf_dir, n, m), f"WITH {_routed(_name, _r)} SELECT '{_name}' AS workload, '{_method}' AS method, max(c) AS hot_rows, max(c) <= floor({X.MEMORY_SHARE} * (SELECT n FROM nn)) AS fits FROM (SELECT count(*) AS c FROM rb GROUP BY pid, bx)")
    # weights: a key's rows lie end to end over the ranges that they fill
    _add(
        f"feasible_{_name}_weighted",
        lambda spark, sf_dir, n=_name: X.feasibility(spark, sf_dir, n, "weighted"),
        f"""WITH {_skewed(_name)}, {_splits(X.K)}, kc AS (SELECT bx AS x, count(*) AS m, sum(count(*)) OVER (ORDER BY bx)::BIGINT - count(*) AS f FROM b GROUP BY bx), ks AS (SELECT x FROM kc), {_LOOKUP},
        w AS (SELECT kc.x, kc.m, kc.f, lo, EXISTS (SELECT 1 FROM sp WHERE split = kc.x) AS hit FROM kc JOIN lk ON kc.x = lk.x),
        rb AS (SELECT bx, (CASE WHEN hit THEN floor((f + {_h("'pick17'", "brid")} / 4294967296.0 * m) * {X.K} / (SELECT n FROM nn))::BIGINT ELSE lo END) % {X.K} AS pid FROM b JOIN w ON bx = x)
        SELECT '{_name}' AS workload, 'weighted' AS method, max(c) AS hot_rows, max(c) <= floor({X.MEMORY_SHARE} * (SELECT n FROM nn)) AS fits FROM (SELECT count(*) AS c FROM rb GROUP BY pid, bx)""",
    )

_add("repeated_samples", lambda spark, sf_dir: sampling.repeated_samples(sampling.hashed_sample(load(spark, sf_dir, "lineitem"), "l_partkey", 0.1, "pilot", list(LINEITEM_ID)), "l_partkey"), f"SELECT count(*) AS samples, count(DISTINCT l_partkey) AS \"values\", count(*) - count(DISTINCT l_partkey) AS repeats FROM lineitem WHERE {_h(chr(39) + 'pilot' + chr(39), ', '.join(LINEITEM_ID))} < {_BOUND}")
_add(
    "stratified_sample",
    lambda spark, sf_dir: sampling.stratified_sample(load(spark, sf_dir, "orders"), ["o_orderkey"], 500, F.col("o_orderpriority"), [h32(F.lit("strata"), F.col("o_orderkey").cast("string")), F.col("o_orderkey")]).select("o_orderkey", "stratum"),
    f"SELECT o_orderkey, o_orderpriority AS stratum FROM (SELECT *, row_number() OVER (PARTITION BY o_orderpriority ORDER BY {_h(chr(39) + 'strata' + chr(39), 'o_orderkey')}, o_orderkey) AS p FROM orders) WHERE p <= greatest(1, 500 // (SELECT count(DISTINCT o_orderpriority) FROM orders))",
)


def acceptance_rejection(spark, sf_dir):
    """Pages by key, accepted with probability rows / most rows."""
    pages = load(spark, sf_dir, "lineitem").groupBy(F.floor(F.col("l_orderkey") / 100).cast("long").alias("page")).agg(F.count("*").alias("rows"))
    most = F.broadcast(pages.agg(F.max("rows").alias("most")))  # one row
    return pages.join(most).where(unit(h32(F.lit("accept"), F.col("page").cast("string"))) < F.col("rows") / F.col("most")).select("page", "rows")


_add("acceptance_rejection", acceptance_rejection, f"WITH g AS (SELECT l_orderkey // 100 AS page, count(*) AS rows FROM lineitem GROUP BY 1) SELECT page, rows FROM g WHERE {_h(chr(39) + 'accept' + chr(39), 'page')} / 4294967296.0 < rows / (SELECT max(rows) FROM g)::DOUBLE")
_add("page_sample", lambda spark, sf_dir: sampling.page_sample(load(spark, sf_dir, "lineitem"), ["l_orderkey"], 2000, 100).groupBy("page").agg(F.count("*").alias("n")))
_add("page_correlation", lambda spark, sf_dir: sampling.page_correlation(load(spark, sf_dir, "lineitem"), "l_partkey", 100), "SELECT round(avg(share), 6) AS distinct_share, count(*) AS pages FROM (SELECT count(DISTINCT l_partkey) / count(*) AS share FROM (SELECT l_partkey, (row_number() OVER () - 1) // 100 AS page FROM lineitem) GROUP BY page)")
_add("page_ids", lambda spark, sf_dir: with_pages(load(spark, sf_dir, "lineitem").select("l_orderkey", "_metadata"), 100).groupBy("page").agg(F.count("*").alias("n"), F.min("row").alias("first"), F.sum("l_orderkey").alias("keys")), "SELECT page, count(*) AS n, min(r) AS first, sum(l_orderkey)::BIGINT AS keys FROM (SELECT l_orderkey, row_number() OVER () - 1 AS r, (row_number() OVER () - 1) // 100 AS page FROM lineitem) GROUP BY page")
for _unit in ("page", "strata"):

    def _by_unit(spark, sf_dir, unit=_unit):
        a, b, on = X.pair(spark, sf_dir, "orders_lineitem")
        return fine_range_join(a, b, on, k=X.K, ranges_per_proc=X.FINE, unit=unit, n_samples=14_400)

    _add(f"join_sampled_by_{_unit}", _by_unit, _pair_sql("orders_lineitem"))
_add("merge_presorted_samples", lambda spark, sf_dir: spark.createDataFrame([(i, v) for i, v in enumerate(sampling.merge_sorted_samples(sampling.presorted(load(spark, sf_dir, "supplier").repartition(4), "s_suppkey")))], "i long, v long"), "SELECT row_number() OVER (ORDER BY s_suppkey) - 1 AS i, s_suppkey AS v FROM supplier")

# Around the joins --------------------------------------------------------------------------------------------------------------

_add(
    "skew_group_by",
    lambda spark, sf_dir: relational.skew_group_by(load(spark, sf_dir, "documents"), ["lang"], {"n": F.count("*"), "c": F.sum("n_chars"), "m": F.max("doc_id")}, {"n": F.sum("n"), "chars": F.sum("c"), "latest": F.max("m")}),
    "SELECT lang, count(*) AS n, sum(n_chars)::BIGINT AS chars, max(doc_id) AS latest FROM documents GROUP BY lang",
)
_add("hot_keys_exact", lambda spark, sf_dir: relational.hot_keys_exact(load(spark, sf_dir, "lineitem"), "l_suppkey", 20), "SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 20")
_add("sample_hot_keys", lambda spark, sf_dir: spark.createDataFrame([(v,) for v in relational.sample_hot_keys(load(spark, sf_dir, "labels"), "quality", 1 << 20)], "quality int"), "SELECT quality FROM labels GROUP BY 1 HAVING count(*) >= 0.01 * (SELECT count(*) FROM labels)")
_add("range_sort_positions", lambda spark, sf_dir: relational.positions(load(spark, sf_dir, "orders").select("o_custkey", "o_orderkey"), "o_custkey", 8, "o_orderkey"), "SELECT o_custkey, o_orderkey, row_number() OVER (ORDER BY o_custkey, o_orderkey) - 1 AS position FROM orders")
_add(
    "band_join",
    lambda spark, sf_dir: relational.band_join(load(spark, sf_dir, "supplier").select("s_suppkey", "s_acctbal"), load(spark, sf_dir, "customer").select("c_custkey", "c_acctbal"), "s_acctbal", "c_acctbal", F.lit(50.0), F.lit(50.0)).select("s_suppkey", "c_custkey"),
    "SELECT s_suppkey, c_custkey FROM supplier JOIN customer ON c_acctbal BETWEEN s_acctbal - 50 AND s_acctbal + 50",
)


def interval_join(spark, sf_dir):
    """All orders: lines are counted by day before the band join, so pairs are at most two for each order."""
    days = load(spark, sf_dir, "lineitem").groupBy("l_shipdate").agg(F.count("*").alias("lines"))
    pairs = relational.band_join(load(spark, sf_dir, "orders").select("o_orderkey", "o_orderdate"), days, "o_orderdate", "l_shipdate", F.expr("interval 0 days"), F.expr("interval 1 days"))
    return pairs.groupBy("o_orderkey").agg(F.sum("lines").alias("n"))


_add("interval_join", interval_join, "SELECT o_orderkey, count(*) AS n FROM orders JOIN lineitem ON l_shipdate BETWEEN o_orderdate AND o_orderdate + INTERVAL 1 DAY GROUP BY 1")
_add(
    "asof_join",
    lambda spark, sf_dir: relational.asof_join(load(spark, sf_dir, "events").select("event_id", "user_id", "ts"), load(spark, sf_dir, "orders").select("o_custkey", "o_orderdate", "o_orderkey"), ("user_id", "o_custkey"), ("ts", "o_orderdate"), ["o_orderkey"], "event_id").select("event_id", "user_id", "o_orderkey"),
    "SELECT event_id, user_id, o_orderkey FROM (SELECT e.event_id, e.user_id, o.o_orderkey, row_number() OVER (PARTITION BY e.event_id ORDER BY o.o_orderdate DESC NULLS LAST, o.o_orderkey DESC) AS p FROM events e LEFT JOIN orders o ON o.o_custkey = e.user_id AND o.o_orderdate <= e.ts) WHERE p = 1",
)
_add(
    "equi_depth",
    lambda spark, sf_dir: relational.equi_depth(load(spark, sf_dir, "orders"), "o_totalprice", 8).select("i", F.round("exact", 6).alias("exact")),
    " UNION ALL ".join(f"SELECT {i}::INT AS i, round(quantile_cont(o_totalprice, {i / 8}), 6) AS exact FROM orders" for i in range(1, 8)),
)
_add("distinct_counts", lambda spark, sf_dir: load(spark, sf_dir, "lineitem").agg(F.countDistinct("l_orderkey").alias("orders"), F.countDistinct("l_partkey", "l_suppkey").alias("pairs"), (F.abs(F.approx_count_distinct("l_orderkey") / F.countDistinct("l_orderkey") - 1) < 0.15).alias("sketch_close")), "SELECT count(DISTINCT l_orderkey) AS orders, count(DISTINCT (l_partkey, l_suppkey)) AS pairs, true AS sketch_close FROM lineitem")
_add(
    "load_report_cube",
    lambda spark, sf_dir: X.all_loads(spark, sf_dir, "product_10k_10", 0).withColumn("method", F.lit("hash")).unionByName(X.all_loads(spark, sf_dir, "product_10k_10", 1).withColumn("method", F.lit("even"))).withColumn("half", F.when(F.col("pid") < 15, "low").otherwise("high")).cube("method", "half").agg(F.sum("cost").alias("cost"), F.max("cost").alias("most"), F.grouping_id().alias("level")),
    f"WITH h AS (WITH {_routed('product_10k_10', 0)}, {_all_loads()} SELECT 'hash' AS method, * FROM ld), e AS (WITH {_routed('product_10k_10', 1)}, {_all_loads()} SELECT 'even' AS method, * FROM ld), u AS (SELECT *, CASE WHEN pid < 15 THEN 'low' ELSE 'high' END AS half FROM (SELECT * FROM h UNION ALL SELECT * FROM e)) SELECT method, half, sum(cost)::BIGINT AS cost, max(cost) AS most, grouping(method, half)::BIGINT AS level FROM u GROUP BY CUBE (method, half)",
)
_add("rollup_events", lambda spark, sf_dir: load(spark, sf_dir, "events").rollup("event_type", F.to_date("ts").alias("day")).agg(F.count("*").alias("n")).select("event_type", F.col("day").cast("string").alias("day"), "n"), "SELECT event_type, day::VARCHAR AS day, count(*) AS n FROM (SELECT event_type, ts::DATE AS day FROM events) GROUP BY ROLLUP (event_type, day)")
_add("json_property", lambda spark, sf_dir: load(spark, sf_dir, "events").groupBy(F.get_json_object("props", "$.k").cast("int").alias("k")).agg(F.count("*").alias("n")), "SELECT json_extract_string(props, '$.k')::INT AS k, count(*) AS n FROM events GROUP BY 1")
_add(
    "window_positions",
    lambda spark, sf_dir: load(spark, sf_dir, "customer").select("c_custkey", F.row_number().over(W.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")).alias("place"), F.ntile(4).over(W.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")).alias("quarter"), F.lag("c_custkey").over(W.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")).alias("before")),
    "SELECT c_custkey, row_number() OVER w AS place, ntile(4) OVER w AS quarter, lag(c_custkey) OVER w AS before FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)",
)
_add(
    "window_recent_events",
    lambda spark, sf_dir: utc(load(spark, sf_dir, "events")).select("event_id", F.count("*").over(W.partitionBy("user_id").orderBy(F.unix_micros("ts")).rangeBetween(-86_400_000_000, 0)).alias("last_day")),
    "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS last_day FROM events",
)
_add("set_operations", lambda spark, sf_dir: load(spark, sf_dir, "customer").select("c_nationkey").intersect(load(spark, sf_dir, "supplier").select("s_nationkey")).unionByName(load(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("c_nationkey")).exceptAll(load(spark, sf_dir, "supplier").select("s_nationkey").distinct())), "SELECT * FROM (SELECT c_nationkey FROM customer INTERSECT SELECT s_nationkey FROM supplier) UNION ALL SELECT * FROM (SELECT n_nationkey FROM nation EXCEPT ALL SELECT DISTINCT s_nationkey FROM supplier)")


def lookups(spark, sf_dir):
    """Three ways to find a range, side by side."""
    df = load(spark, sf_dir, "lineitem").select("l_partkey")
    table = exact_splits(df, "l_partkey", 40)
    lower = exact_splits(df, "l_partkey", 40, "lower")
    native = relational.range_lookup(df, "l_partkey", table).withColumn("arrow", sqlapi.arrow_lookup(table)("l_partkey"))
    jvm = relational.range_lookup(df, "l_partkey", lower).select("l_partkey", F.col("lo").alias("low_range"))
    a = native.groupBy("l_partkey", "lo", "arrow").agg(F.count("*").alias("n"))
    b = sqlapi.bucketizer_lookup(jvm, "l_partkey", lower).groupBy("l_partkey", "low_range", "range_id").count().drop("count")
    return a.join(b, "l_partkey")


_add("range_lookups", lookups, f"WITH {_splits(40, 'lineitem', 'l_partkey')}, ks AS (SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY 1), f AS (SELECT l_partkey, n, count(*) FILTER (split < l_partkey) AS lo, count(*) FILTER (split <= l_partkey) AS le FROM ks, sp GROUP BY 1, 2) SELECT l_partkey, lo, lo AS arrow, n, le AS low_range, le AS range_id FROM f")
_add("splits_of_groups", lambda spark, sf_dir: sqlapi.splits_of_groups(load(spark, sf_dir, "orders"), "o_orderstatus", "o_custkey", 4).select("o_orderstatus", F.posexplode("splits").alias("i", "split")), "SELECT o_orderstatus, (i - 1)::INT AS i, o_custkey AS split FROM (SELECT o_orderstatus, o_custkey, row_number() OVER (PARTITION BY o_orderstatus ORDER BY o_custkey) - 1 AS rn, count(*) OVER (PARTITION BY o_orderstatus) AS c FROM orders) o JOIN (SELECT unnest([1, 2, 3]) AS i) ON rn = i * c // 4")


def udtf_split_table(spark, sf_dir):
    sqlapi.register(spark)
    return spark.sql("SELECT range_id, low, high, round(weight_of_low, 6) AS weight_of_low FROM split_table(array(1, 2, 3, 4, 4, 4, 4, 4, 4, 4, 4, 6), 3)")


_add("udtf_split_table", udtf_split_table, "SELECT * FROM (VALUES (0, NULL::BIGINT, 4::BIGINT, NULL::DOUBLE), (1, 4, 4, 0.5), (2, 4, NULL, 0.375)) t(range_id, low, high, weight_of_low)")


def sql_range_join(spark, sf_dir):
    a, b, _ = X.pair(spark, sf_dir, "part_lineitem")
    sqlapi.register_routed(a, b, ("p_partkey", "l_partkey"), exact_splits(b, "l_partkey", 80, "upper", 8))
    return spark.sql("SELECT p_brand, count(*) AS n FROM routed_build r JOIN routed_probe s ON r.pid = s.pid AND r.p_partkey = s.l_partkey GROUP BY p_brand")


_add("sql_range_join", sql_range_join, "SELECT p_brand, count(*) AS n FROM part JOIN lineitem ON p_partkey = l_partkey GROUP BY 1")

# Streams ---------------------------------------------------------------------------------------------------------------------------

_add(
    "stream_static_join",
    lambda spark, sf_dir: streams.drained(streams.routed_static_join(streams.stream_of(spark, sf_dir, "events").select("event_id", "user_id"), load(spark, sf_dir, "customer").select("c_custkey", "c_nationkey"), [("user_id", "c_custkey")], exact_splits(load(spark, sf_dir, "events"), "user_id", 80, "upper", 8)).select("event_id", "c_nationkey")),
    "SELECT event_id, c_nationkey FROM events JOIN customer ON user_id = c_custkey",
)
_add(
    "stream_hot_windows",
    lambda spark, sf_dir: streams.drained(streams.hot_windows(streams.stream_of(spark, sf_dir, "events"), "ts", "event_type")).select(F.unix_seconds("begins").alias("begins"), "event_type", "n"),
    "WITH g AS (SELECT (epoch_us(ts) // 1000000 // 21600 * 21600)::BIGINT AS begins, event_type, count(*) AS n FROM events GROUP BY 1, 2) SELECT begins, event_type, n FROM g WHERE begins + 21600 <= (SELECT epoch_us(max(ts)) // 1000000 - 3600 FROM events)",
)
_add(
    "stream_hot_windows_all",
    lambda spark, sf_dir: streams.drained(streams.hot_windows(streams.stream_of(spark, sf_dir, "events"), "ts", "event_type"), "complete").select(F.unix_seconds("begins").alias("begins"), "event_type", "n"),
    "SELECT (epoch_us(ts) // 1000000 // 21600 * 21600)::BIGINT AS begins, event_type, count(*) AS n FROM events GROUP BY 1, 2",
)
_add(
    "stream_sliding_windows",
    lambda spark, sf_dir: streams.drained(streams.hot_windows(streams.stream_of(spark, sf_dir, "events"), "ts", "event_type", "6 hours", "1 hour", "2 hours"), "complete").select(F.unix_seconds("begins").alias("begins"), "event_type", "n"),
    "SELECT ((epoch_us(ts) // 1000000 // 7200 - j) * 7200)::BIGINT AS begins, event_type, count(*) AS n FROM events, (SELECT unnest([0, 1, 2]) AS j) GROUP BY 1, 2",
)
_add(
    "stream_sessions",
    lambda spark, sf_dir: streams.drained(streams.sessions(streams.stream_of(spark, sf_dir, "events"), "ts", "user_id", "12 hours"), "complete").select(F.unix_micros("begins").alias("begins"), F.unix_micros("ends").alias("ends"), "user_id", "n"),
    """WITH g AS (SELECT user_id, epoch_us(ts) AS t, lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) AS b FROM events),
    s AS (SELECT user_id, t, sum(CASE WHEN b IS NULL OR t - b >= 43200000000 THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY t) AS s FROM g)
    SELECT min(t) AS begins, max(t) + 43200000000 AS ends, user_id, count(*) AS n FROM s GROUP BY user_id, s""",
)


def stream_pairs(spark, sf_dir):
    """Two streams: a user's events and the same user's later events within a day."""
    a = streams.stream_of(spark, sf_dir, "events").select(F.col("event_id").alias("first"), "user_id", "ts")
    b = streams.stream_of(spark, sf_dir, "events").select(F.col("event_id").alias("second"), F.col("user_id").alias("u"), F.col("ts").alias("later"))
    return streams.drained(streams.interval_join(a, b, ("user_id", "u"), ("ts", "later"), "1 day", "2 days")).select("first", "second")


_add("stream_stream_join", stream_pairs, "SELECT a.event_id AS first, b.event_id AS second FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 DAY")
_add("stream_deduplicated", lambda spark, sf_dir: streams.drained(streams.deduplicated(streams.stream_of(spark, sf_dir, "events").select("event_id", "ts"), "ts", "event_id")).select("event_id"), "SELECT DISTINCT event_id FROM events")
