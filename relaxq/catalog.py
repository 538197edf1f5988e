"""Every method, workload and operator as a named query, with its SQL twin where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import baselines, measures, twin
from . import workloads as w
from .functions import distance as dist
from .operators import grouped, timejoins
from .operators.grouped import prune_side
from .operators.skyline import known, local_skyline, merge
from .plans import block_descent, lattice, planner, strategies, topk
from .query import JoinOn, RelaxQuery, Relation, Sel
from .sources.tables import read
from .streaming import skyline_stream as stream

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def _skyline(name: str, q: RelaxQuery, how: Callable[[RelaxQuery], DataFrame]) -> None:
    QUERIES[name] = lambda spark, d: how(q.bind(spark, d))
    SQL[name] = twin.skyline_sql(q)


S = strategies
for _name, _how in {
    "sky_join_first": S.join_first,
    "sky_join_first_nl": lambda q: S.join_first(q, "nl"),
    "sky_join_first_hash": lambda q: S.join_first(q, "hash"),
    "sky_join_first_merge": lambda q: S.join_first(q, "merge"),
    "sky_join_first_broadcast": lambda q: S.join_first(q, "broadcast"),
    "sky_join_first_sort_filter": lambda q: S.join_first(q, method="sfs"),
    "sky_join_first_anti": lambda q: S.join_first(q, method="anti"),
    "sky_fused": S.fused,
    "sky_fused_broadcast": lambda q: S.fused(q, "broadcast"),
    "sky_fused_merge": lambda q: S.fused(q, "merge"),
    "sky_fused_cogroup": lambda q: S.fused(q, "cogroup"),
    "sky_keywise": S.keywise,
    "sky_keywise_both": lambda q: S.keywise(q, ("R", "S")),
    "sky_keywise_salted": lambda q: S.keywise(q, ("R", "S"), salt=8),
    "sky_keywise_auto": lambda q: S.keywise(q, local="auto"),
    "sky_sorted_rounds": S.sorted_rounds,
    "sky_witness": S.witness,
}.items():
    _skyline(_name, w.w1(), _how)

for _kind in ("independent", "correlated", "anticorrelated"):
    _skyline(f"sky_{_kind}", w.w2(_kind), S.fused)
    for _dims in ("ae", "ade"):
        _skyline(f"sky_{_kind}_{len(_dims)}dims", w.w2(_kind, _dims), planner.relax)
_skyline("sky_correlated_sorted_rounds", w.w2("correlated"), S.sorted_rounds)
_skyline("sky_independent_keywise", w.w2("independent"), S.keywise)
for _n in range(2, 7):
    _skyline(f"sky_dims_{_n}", w.w4(_n), S.fused)
_skyline("sky_dims_6_keywise", w.w4(6), lambda q: S.keywise(q, ("R", "S")))
for _n in (5, 8, 12, 15):  # fifteenths of the orders, whatever their number
    _skyline(f"sky_size_{_n}_of_15", w.w1(f"o_orderkey % 15 < {_n}"), S.fused)
for _m in range(1, 6):
    _skyline(f"sky_fanout_{_m}", w.w3(_m), S.fused)
_skyline("sky_fanout_ten", w.w1c(), planner.relax)
_skyline("sky_relax_some", w.w1().relax("price", "qty"), planner.relax)
_skyline("sky_node_s", w.w1().relax("ext", "qty"), planner.relax)


def _w7(spark: SparkSession, d: str, q: str, node: str) -> RelaxQuery:
    return w.w7(q, w.w7_top(spark, d)).node(node).bind(spark, d)


#: Nodes of w7 of which one side is a few rows of a hard condition: the SQL twins of the others store all pairs of the table with itself.
_W7_SQL = {("q2", "J"), ("q2", "RJ"), ("q3", "J"), ("q3", "RJ"), ("q3", "SJ")}


def _block(name: str, q: str, node: str, how: Callable[[RelaxQuery], DataFrame]) -> None:
    QUERIES[name] = lambda spark, d: how(_w7(spark, d, q, node))
    if (q, node) in _W7_SQL:
        SQL[name] = w.w7_sql(twin.skyline_sql(w.w7(q, w.W7_MARKS).node(node)))


for _q in ("q1", "q2", "q3"):
    for _node in ("J", "RJ", "SJ", "RSJ"):
        _block(f"sky_block_{_q}_{_node.lower()}", _q, _node, block_descent.run)
_block("sky_band_rj", "q3", "RJ", block_descent.band)
_block("sky_band_rsj", "q3", "RSJ", block_descent.band)
_block("sky_cross", "q2", "J", baselines.cross_skyline)
_skyline("sky_theta_join", RelaxQuery((Relation("c", "customer", ("c_custkey",)), Relation("s", "supplier", ("s_suppkey",))), (Sel("cbal", "c", "c_acctbal", "<=", -985),), (JoinOn("rich", "c", "c_acctbal", "s", "s_acctbal", ">"),)).node("J"), block_descent.run)
_skyline("sky_strict_step", RelaxQuery((Relation("c", "customer", ("c_custkey",)), Relation("o", "orders", ("o_orderkey",))), (Sel("seg", "c", "c_nationkey", "<", 0, step=1.0), Sel("price", "o", "o_totalprice", "between", 100, 900)), (JoinOn("ckey", "c", "c_custkey", "o", "o_custkey"),)), planner.relax)


def _ranked(name: str, q: RelaxQuery, weights: dict[str, float], how: Callable[[RelaxQuery], DataFrame], on_skyline: bool = True) -> None:
    QUERIES[name] = lambda spark, d: how(q.bind(spark, d))
    SQL[name] = twin.ranked_sql(q, weights, 10, on_skyline)


_W2 = {"a": 0.2, "b": 0.4, "d": 0.3, "e": 0.1}
for _s in ("fused", "keywise", "sorted_rounds", "join_first", "witness"):
    _ranked(f"topk_orders_{_s}", w.w1(), w.WEIGHTS, lambda q, s=_s: topk.ranked_skyline(q, w.WEIGHTS, 10, s))
for _kind in ("independent", "correlated", "anticorrelated"):
    _ranked(f"topk_{_kind}", w.w2(_kind), _W2, lambda q: topk.ranked_skyline(q, _W2, 10))
_ranked("plain_topk", w.w1(), w.WEIGHTS, lambda q: baselines.plain_topk(q, w.WEIGHTS, 10), False)
_EVEN = {"r": 0.15, "s": 0.15, "ship": 0.15}
for _q in ("q1", "q2", "q3"):
    _block(f"topk_block_{_q}", _q, "RSJ", lambda q: topk.ranked_skyline(q, _EVEN, 10))

_skyline("multi_join3", w.w11(), S.fused)
_skyline("multi_join3_join_first", w.w11(), S.join_first)
_skyline("multi_join3_sorted_rounds", w.w11(), S.sorted_rounds)
_skyline("multi_join3_keywise", w.w11(), lambda q: S.keywise(q, ("R", "S")))
_MULTI = RelaxQuery(
    (Relation("n", "nation", ("n_nationkey",)), Relation("s", "supplier", ("s_suppkey",)), Relation("r", "region", ("r_regionkey",))),
    (Sel("sbal", "s", "s_acctbal", ">=", 12000), Sel("reg", "r", "r_regionkey", ">=", 6)),
    (JoinOn("sn", "n", "n_nationkey", "s", "s_nationkey"), JoinOn("nr", "n", "n_regionkey", "r", "r_regionkey")),
).relax("sbal", "reg", "sn", "nr")
_skyline("multi_join3_block", _MULTI, block_descent.run)

_skyline("nonnum_priority", w.w12(), S.fused)
_skyline("nonnum_category", w.category(), planner.relax)
_skyline("nonnum_edit", w.edit(), planner.relax)
_skyline("json_relax", w.json_query(), planner.relax)
_skyline("events_join", w.w13(), planner.relax)

for _case, (_c, _s2) in w.W10_CASES.items():
    _q10 = w.w10(_c, _s2)
    QUERIES[f"lattice_walk_case{_case}"] = lambda spark, d, q=_q10: _walked(q.bind(spark, d))


def _walked(q: RelaxQuery) -> DataFrame:
    out = lattice.walk(q)
    return out.result.select(*q.shown()).withColumn("node", F.lit(out.node)).withColumn("cause", F.lit(out.cause.case))


_NODE = {"0": "", "1": "J", "2r": "R", "2s": "S", "3": "RS"}
for _case, (_c, _s2) in w.W10_CASES.items():
    _q10 = w.w10(_c, _s2).node(_NODE[_case])
    SQL[f"lattice_walk_case{_case}"] = f"select {', '.join(_q10.shown())}, '{_NODE[_case]}' as node, '{_case.upper()}' as cause from ({twin.skyline_sql(_q10)})"
for _node in ("R", "S", "J", "RS", "RJ", "SJ", "RSJ"):
    _skyline(f"lattice_node_{_node.lower()}", w.w10(*w.W10_CASES["3"]).node(_node), planner.relax)

_PROFILE = w.w10(*w.W10_CASES["1"])
QUERIES["lattice_profile"] = lambda spark, d: lattice.profile(_PROFILE.bind(spark, d))
SQL["lattice_profile"] = """select (case when c_acctbal <= -985 then 0 else 4 end + case when s_acctbal >= 9900 then 0 else 2 end + case when c_nationkey = s_nationkey then 0 else 1 end) as mask,
count(*) as pairs from customer, supplier group by 1"""
QUERIES["lattice_highest_nodes"] = lambda spark, d: spark.createDataFrame([(n,) for n in lattice.highest_nodes(_PROFILE.bind(spark, d))], "node string")
SQL["lattice_highest_nodes"] = f"""with m as (select distinct mask from ({SQL['lattice_profile']})) select (case when mask & 4 > 0 then 'R' else '' end || case when mask & 2 > 0 then 'S' else '' end || case when mask & 1 > 0 then 'J' else '' end) as node
from m a where not exists (select 1 from m b where b.mask & a.mask = b.mask and b.mask <> a.mask)"""


def _cube(spark: SparkSession, d: str) -> DataFrame:
    """Unsatisfied flags of one side, counted over all their combinations."""
    c = read(spark, d, "customer").select((F.col("c_acctbal") > -900).alias("bal"), (F.col("c_nationkey") > 3).alias("nation"))
    return c.cube("bal", "nation").agg(F.count("*").alias("n"))


QUERIES["lattice_cube"] = _cube
SQL["lattice_cube"] = "select c_acctbal > -900 as bal, c_nationkey > 3 as nation, count(*) as n from customer group by cube (c_acctbal > -900, c_nationkey > 3)"

for _name, _q in {"w1": w.w1(), "correlated": w.w2("correlated"), "anticorrelated": w.w2("anticorrelated")}.items():
    QUERIES[f"measure_counts_{_name}"] = lambda spark, d, q=_q: measures.answer_counts(q.bind(spark, d))
    SQL[f"measure_counts_{_name}"] = twin.count_sql(_q)
QUERIES["measure_pruning"] = lambda spark, d: measures.pruning(w.w4(2).bind(spark, d))
SQL["measure_pruning"] = """select 'o' as side, count(*) as n_rows, count(*) as n_left from orders union all
select 'l', count(*), count(*) filter (where a = m) from (select a, min(a) over (partition by l_orderkey) as m from (select l_orderkey, greatest(0.0, 104500.0 - l_extendedprice) as a from lineitem))"""
_PLAIN = twin.ranked_sql(w.w1(), w.WEIGHTS, 10, False)
QUERIES["measure_side_local_recall"] = lambda spark, d: measures.agreement(baselines.side_local(w.w1c().bind(spark, d)), planner.relax(w.w1c().bind(spark, d)))
QUERIES["measure_topk_overlap"] = lambda spark, d: measures.agreement(baselines.plain_topk(w.w1().bind(spark, d), w.WEIGHTS, 10), topk.ranked_skyline(w.w1().bind(spark, d), w.WEIGHTS, 10))
QUERIES["measure_comparisons"] = lambda spark, d: measures.comparisons(w.w1().bind(spark, d))
QUERIES["measure_sorted_access"] = lambda spark, d: spark.createDataFrame(
    [(kind, x["round"], x["quantile"], x["accesses"], x["probes"], x["kept"], x["stopped"]) for kind in ("natural", "correlated", "independent") for x in measures.sorted_access_log(w.dataset(kind).bind(spark, d))],
    "data string, round int, quantile double, accesses bigint, probes bigint, kept bigint, stopped string",
)
QUERIES["measure_block_pairs"] = lambda spark, d: spark.createDataFrame([(x["level"], x["pushed"], x["kept"], x["witnesses"]) for x in measures.descent_log(_w7(spark, d, "q3", "RJ"), leaf_pairs=-1)], "level int, pushed bigint, kept bigint, witnesses int")

QUERIES["side_local"] = lambda spark, d: baselines.side_local(w.w1c().bind(spark, d))
_P = w.w1c()
SQL["side_local"] = f"""with c as (select * from (select c_custkey, greatest(0.0, c_acctbal + 990.0) as rx_bal from customer) where rx_bal = (select min(greatest(0.0, c_acctbal + 990.0)) from customer)),
o as (select * from (select o_orderkey, o_totalprice, o_custkey, greatest(0.0, o_totalprice - 1000.0) as rx_price from orders) where rx_price = (select min(greatest(0.0, o_totalprice - 1000.0)) from orders))
select {', '.join([*_P.shown(), *_P.dims])} from c join o on c_custkey = o_custkey"""


SQL["measure_side_local_recall"] = twin.agreement_sql(SQL["side_local"], twin.skyline_sql(_P))
SQL["measure_topk_overlap"] = twin.agreement_sql(_PLAIN, twin.ranked_sql(w.w1(), w.WEIGHTS, 10))


def _widened(spark: SparkSession, d: str) -> DataFrame:
    found = baselines.trial_and_error(w.w10(*w.W10_CASES["2r"]).bind(spark, d), 0.05)
    return planner.exact(found.query).withColumn("steps", F.lit(found.steps))


QUERIES["trial_and_error"] = _widened
_STEPS = "with k as (select unnest(range(0, 61)) as steps), p as (select steps, c_custkey, c_nationkey, s_suppkey, s_nationkey from k, customer, supplier where c_acctbal <= -1500.0 + 1500.0 * 0.05 * steps and s_acctbal >= 9500.0 - 9500.0 * 0.05 * steps and c_nationkey = s_nationkey)"
SQL["trial_and_error"] = f"{_STEPS} select c_custkey, c_nationkey, s_suppkey, s_nationkey, cast(steps as integer) as steps from p where steps = (select min(steps) from p)"

_JOBS = [(1, 92047, 80), (2, 93652, 95), (3, 82632, 120), (4, 90391, 130)]
_PEOPLE = [(1, 93652, 3), (2, 92612, 6), (3, 82632, 5), (4, 90931, 1)]


def running_example(spark: SparkSession, node: str) -> RelaxQuery:
    jobs = spark.createDataFrame(_JOBS, "jid int, zip int, salary int")
    people = spark.createDataFrame(_PEOPLE, "cid int, zip int, experience int")
    return example_query(jobs, people).node(node)


def example_query(jobs: DataFrame | None = None, people: DataFrame | None = None) -> RelaxQuery:
    return RelaxQuery((Relation("r", "jobs", ("jid",), df=jobs), Relation("s", "people", ("cid",), df=people)), (Sel("salary", "r", "salary", "<=", 95), Sel("experience", "s", "experience", ">=", 5)), (JoinOn("zip", "r", "zip", "s", "zip"),))


def _values(rows: list[tuple], cols: str) -> str:
    return f"(select * from (values {', '.join(map(str, rows))}) t({cols}))"


for _node in ("R", "S", "RS"):
    QUERIES[f"running_example_{_node.lower()}"] = lambda spark, d, n=_node: planner.relax(running_example(spark, n))
    SQL[f"running_example_{_node.lower()}"] = twin.skyline_sql(example_query().node(_node)).replace("from jobs", f"from {_values(_JOBS, 'jid, zip, salary')}").replace("from people", f"from {_values(_PEOPLE, 'cid, zip, experience')}")

#: The running example's form on given tables, for its nodes with a loose join: parts stand for jobs, suppliers for people; no operands are equal.
_LIKE_EXAMPLE = RelaxQuery(
    (Relation("r", "part", ("p_partkey",)), Relation("s", "supplier", ("s_suppkey",))),
    (Sel("salary", "r", "p_retailprice", "<=", 900), Sel("experience", "s", "s_acctbal", ">=", 9500)),
    (JoinOn("zip", "r", "p_size", "s", "s_nationkey + 60"),),
)
for _node in ("J", "RJ", "SJ", "RSJ"):
    _skyline(f"running_example_{_node.lower()}", _LIKE_EXAMPLE.node(_node), planner.relax)

_R4, _S4 = [(13, 36, 55), (6, 34, 55), (4, 38, 55)], [(55, 72, 93), (55, 73, 95), (55, 71, 96), (55, 70, 92)]


#: Four lists on given tables, two of either side, each by the distance from a target.
_FOUR = RelaxQuery(
    (Relation("p", "part", ("p_partkey",)), Relation("l", "lineitem", w.LINE)),
    (Sel("a", "p", "p_size", "=", 10), Sel("b", "p", "p_retailprice", "=", 1030), Sel("d", "l", "l_quantity", "=", 25), Sel("e", "l", "l_extendedprice", "=", 50_000)),
    (JoinOn("c", "p", "p_partkey", "l", "l_partkey"),),
)
_skyline("four_list_example", _FOUR, S.sorted_rounds)

QUERIES["exact_invariant"] = lambda spark, d: planner.relax(w.w10(*w.W10_CASES["0"]).node("RS").bind(spark, d)).select("c_custkey", "s_suppkey")
SQL["exact_invariant"] = "select c_custkey, s_suppkey from customer join supplier on c_nationkey = s_nationkey where c_acctbal <= -900 and s_acctbal >= 9500"


def _amounts(spark: SparkSession, d: str) -> DataFrame:
    from .functions.metric import amount

    o = read(spark, d, "orders")
    between = Sel("m", "o", "o_totalprice", "between", 1000, 2000)
    return o.select("o_orderkey", amount(w.PRICE).alias("le"), amount(w.ORDER_DAY).alias("ge"), amount(Sel("e", "o", w.PRIORITY, "=", 3)).alias("eq"), amount(between).alias("mid"))


QUERIES["amount_selection"] = _amounts
SQL["amount_selection"] = f"select o_orderkey, greatest(0.0::double, o_totalprice - 2000) as le, greatest(0.0::double, 2390.0::double - {w.DAY[1]}) as ge, abs(cast(substr(o_orderpriority, 1, 1) as double) - 3) as eq, greatest(0.0::double, 1000 - o_totalprice, o_totalprice - 2000) as mid from orders"
_JA = RelaxQuery((Relation("n", "nation", ("n_nationkey",)), Relation("s", "supplier", ("s_suppkey",))), (), (JoinOn("k", "n", "n_nationkey", "s", "s_nationkey"),)).relax("k")
QUERIES["amount_join"] = lambda spark, d: _JA.finish(_JA.bind(spark, d).pairs())
SQL["amount_join"] = "select n_nationkey, s_suppkey, abs(cast(n_nationkey as double) - s_nationkey) as rx_k from nation, supplier"


def _vectors(spark: SparkSession, d: str) -> DataFrame:
    from .functions.distance import euclidean

    e = read(spark, d, "embeddings")
    return e.select("vec_id", F.expr(euclidean("embedding", [0.0] * 64)[0]).alias("dist"))


QUERIES["vector_distance"] = _vectors
SQL["vector_distance"] = "select vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x: cast(x as double) * cast(x as double)))), 6) as dist from embeddings"

_EV = "greatest(0.0D, 300 - value)"


def _event_amounts(df: DataFrame) -> DataFrame:
    return df.select("ts", "user_id", F.expr(_EV).alias("rx_value"), F.expr("cast(user_id as double)").alias("rx_user"))


QUERIES["events_window_skyline"] = lambda spark, d: stream.window_skyline(_event_amounts(read(spark, d, "events")), stream.tumbling("ts", "1 day"), ["rx_value", "rx_user"])
_WS = "with v as (select distinct date_trunc('day', ts) as start, greatest(0.0::double, 300 - value) as rx_value, cast(user_id as double) as rx_user from events)"
SQL["events_window_skyline"] = f"{_WS} select start, start + interval 1 day as \"end\", rx_value, rx_user from v a where not exists (select 1 from v b where a.start = b.start and b.rx_value <= a.rx_value and b.rx_user <= a.rx_user and (b.rx_value < a.rx_value or b.rx_user < a.rx_user))"
QUERIES["events_session_skyline"] = lambda spark, d: stream.session_skyline(_event_amounts(read(spark, d, "events")), "ts", "20 minutes", ["rx_value", "rx_user"])

SQL["events_session_skyline"] = """with o as (select *, case when ts - lag(ts) over (order by ts) < interval 20 minute then 0 else 1 end as opens from events),
g as (select *, sum(opens) over (order by ts) as s from o),
v as (select distinct min(ts) over (partition by s) as start, max(ts) over (partition by s) + interval 20 minute as "end", greatest(0.0::double, 300 - value) as rx_value, cast(user_id as double) as rx_user from g)
select * from v a where not exists (select 1 from v b where a.start = b.start and b.rx_value <= a.rx_value and b.rx_user <= a.rx_user and (b.rx_value < a.rx_value or b.rx_user < a.rx_user))"""


def _streamed(spark: SparkSession, d: str) -> DataFrame:
    source = _event_amounts(_source(spark, d))
    best = stream.running_windows(source, "ts", "1 day", "1 hour", ["rx_value", "rx_user"])
    return stream.drain_latest(best, ["start", "end"]).withColumns({c: F.col(c).cast("timestamp_ntz") for c in ("start", "end")})


QUERIES["events_stream_skyline"] = _streamed
SQL["events_stream_skyline"] = SQL["events_window_skyline"]
_SLIDE = ("1 day", "12 hours")
QUERIES["events_sliding_skyline"] = lambda spark, d: stream.window_skyline(_event_amounts(read(spark, d, "events")), stream.tumbling("ts", *_SLIDE), ["rx_value", "rx_user"])
SQL["events_sliding_skyline"] = """with e as (select time_bucket(interval 12 hour, ts, timestamp '1970-01-01') - k * interval 12 hour as start, greatest(0.0::double, 300 - value) as rx_value, cast(user_id as double) as rx_user from events, (values (0), (1)) t(k)),
v as (select distinct * from e) select start, start + interval 1 day as "end", rx_value, rx_user from v a
where not exists (select 1 from v b where a.start = b.start and b.rx_value <= a.rx_value and b.rx_user <= a.rx_user and (b.rx_value < a.rx_value or b.rx_user < a.rx_user))"""


def _source(spark: SparkSession, d: str) -> DataFrame:
    events = read(spark, d, "events")
    return spark.readStream.schema(events.schema).option("pathGlobFilter", "events.parquet*").parquet(d).withColumn("ts", F.col("ts").cast("timestamp"))


def _with_static(spark: SparkSession, d: str) -> DataFrame:
    e = _source(spark, d).select("event_id", "user_id", F.expr("greatest(0.0D, 300 - value)").alias("rx_value"))
    c = read(spark, d, "customer").select("c_custkey", F.expr("greatest(0.0D, c_acctbal + 900)").alias("rx_bal"))
    return stream.drain(stream.with_static(e, c, F.col("user_id") == F.col("c_custkey")).select("event_id", "c_custkey", "rx_bal", "rx_value"))


QUERIES["stream_static_join"] = _with_static
SQL["stream_static_join"] = "select event_id, c_custkey, greatest(0.0::double, c_acctbal + 900) as rx_bal, greatest(0.0::double, 300 - value) as rx_value from events join customer on user_id = c_custkey"


def _interval(spark: SparkSession, d: str) -> DataFrame:
    a = _source(spark, d).where("event_type = 'purchase'").select("event_id", "user_id", "ts")
    b = _source(spark, d).where("event_type = 'click'").select(F.col("event_id").alias("click_id"), F.col("user_id").alias("click_user"), F.col("ts").alias("click_ts"))
    return stream.drain(stream.interval_join(a, b, [("user_id", "click_user")], "ts", "click_ts", "1 hour", "2 hours").select("event_id", "click_id"))


QUERIES["stream_interval_join"] = _interval
SQL["stream_interval_join"] = "select a.event_id, b.event_id as click_id from events a join events b on a.user_id = b.user_id and a.event_type = 'purchase' and b.event_type = 'click' and b.ts <= a.ts and b.ts >= a.ts - interval 1 hour"
QUERIES["stream_running_skyline"] = lambda spark, d: stream.drain_latest(stream.running_skyline(_source(spark, d).select("event_type", F.expr("greatest(0.0D, 300 - value)").alias("rx_value"), F.expr("cast(user_id as double)").alias("rx_user")), "event_type", ["rx_value", "rx_user"]), ["key"])
_GROUP = "with v as (select distinct event_type, greatest(0.0::double, 300 - value) as rx_value, cast(user_id as double) as rx_user from events) select {0} from v a where not exists (select 1 from v b where a.event_type = b.event_type and b.rx_value <= a.rx_value and b.rx_user <= a.rx_user and (b.rx_value < a.rx_value or b.rx_user < a.rx_user))"
SQL["stream_running_skyline"] = _GROUP.format("event_type as key, rx_value, rx_user")
QUERIES["grouped_skyline"] = lambda spark, d: grouped.grouped_skyline(_event_amounts(read(spark, d, "events").withColumn("ts", F.col("event_type"))), ["ts"], ["rx_value", "rx_user"]).withColumnRenamed("ts", "event_type")
SQL["grouped_skyline"] = _GROUP.format("event_type, rx_value, rx_user")


def _table_function(spark: SparkSession, d: str) -> DataFrame:
    grouped.register_table_function(spark)
    _event_amounts(read(spark, d, "events")).select("rx_value", "rx_user", F.pmod("user_id", F.lit(7)).cast("double").alias("part")).createOrReplaceTempView("relaxq_events")
    return spark.sql("select rx_value, rx_user, part from relax_skyline(table(relaxq_events) partition by part)")


QUERIES["table_function_skyline"] = _table_function
SQL["table_function_skyline"] = "with v as (select distinct cast(user_id % 7 as double) as part, greatest(0.0::double, 300 - value) as rx_value, cast(user_id as double) as rx_user from events) select * from v a where not exists (select 1 from v b where a.part = b.part and b.rx_value <= a.rx_value and b.rx_user <= a.rx_user and (b.rx_value < a.rx_value or b.rx_user < a.rx_user))"


def _black_box(spark: SparkSession, d: str) -> DataFrame:
    from .functions.distance import register_black_box

    register_black_box(spark, "far_from_target", _far)
    return planner.relax(BLACK_BOX.bind(spark, d))


def _far(size: int, price: float) -> float:
    return abs(size - 25) * 2.0 + (0.0 if price <= 950 else 1.0)


_BB_SQL = "abs(p_size - 25) * 2.0 + case when p_retailprice <= 950 then 0.0 else 1.0 end"
BLACK_BOX = RelaxQuery((Relation("p", "part", ("p_partkey",)), Relation("l", "lineitem", w.LINE)), (Sel("box", "p", "p_size", distance=("far_from_target(p_size, p_retailprice)", _BB_SQL)), Sel("ext", "l", "l_extendedprice", "<=", 800)), (JoinOn("pkey", "p", "p_partkey", "l", "l_partkey"),))
QUERIES["nonnum_black_box"] = _black_box
SQL["nonnum_black_box"] = twin.skyline_sql(BLACK_BOX)
QUERIES["as_of_event"] = lambda spark, d: timejoins.as_of(read(spark, d, "events").where("event_type = 'purchase'").select("event_id", "ts", "user_id"), read(spark, d, "events").where("event_type = 'click'").select("event_id", "ts", "user_id"), ["user_id"], "ts", "ts", "event_id", 6 * 3600).select("event_id", "match_id")
SQL["as_of_event"] = "select a.event_id, max_by(b.event_id, (b.ts, b.event_id)) as match_id from (select * from events where event_type = 'purchase') a left join (select * from events where event_type = 'click') b on a.user_id = b.user_id and b.ts <= a.ts and a.ts - b.ts <= interval 6 hour group by a.event_id"


def _ranks(spark: SparkSession, d: str) -> DataFrame:
    from pyspark.sql import Window as W

    o = read(spark, d, "orders").select("o_custkey", "o_orderkey", F.expr(w.PRICE.amount()).alias("rx"))
    by = W.partitionBy("o_custkey").orderBy("rx", "o_orderkey")
    return o.select("o_custkey", "o_orderkey", F.row_number().over(by).alias("place"), F.min("rx").over(by.rowsBetween(W.unboundedPreceding, -1)).alias("best_before"), F.lag("rx").over(by).alias("before")).where("place <= 3")


QUERIES["window_rank_amounts"] = _ranks
SQL["window_rank_amounts"] = "select * from (select o_custkey, o_orderkey, row_number() over b as place, min(rx) over (b rows between unbounded preceding and 1 preceding) as best_before, lag(rx) over b as before from (select *, greatest(0.0::double, o_totalprice - 2000) as rx from orders) window b as (partition by o_custkey order by rx, o_orderkey)) where place <= 3"
QUERIES["rollup_counts"] = lambda spark, d: read(spark, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.min(F.expr(w.EXT.amount())).alias("least"))
SQL["rollup_counts"] = "select l_returnflag, l_linestatus, count(*) as n, min(greatest(0.0::double, 104500 - l_extendedprice)) as least from lineitem group by rollup (l_returnflag, l_linestatus)"
QUERIES["set_ops_compare"] = lambda spark, d: S.fused(w.w1().bind(spark, d)).select("o_orderkey", "l_partkey").exceptAll(baselines.plain_topk(w.w1().bind(spark, d), w.WEIGHTS, 10).select("o_orderkey", "l_partkey"))
SQL["set_ops_compare"] = f"(select o_orderkey, l_partkey from ({twin.skyline_sql(w.w1())})) except all (select o_orderkey, l_partkey from ({twin.ranked_sql(w.w1(), w.WEIGHTS, 10, False)}))"


def _parsed(spark: SparkSession, d: str) -> DataFrame:
    from .parse import relax_sql

    tables = {t: read(spark, d, t) for t in ("customer", "orders")}
    return relax_sql(spark, "select c.c_custkey, o.o_orderkey from customer c, orders o where c.c_acctbal <= -990 and o.o_totalprice <= 1000 and c.c_custkey = o.o_custkey and o.o_orderstatus = 'F'", tables)


QUERIES["sql_text"] = _parsed
SQL["sql_text"] = twin.skyline_sql(RelaxQuery((Relation("c", "customer", ("c_custkey",)), Relation("o", "orders", ("o_orderkey",), "o_orderstatus = 'F'")), (Sel("s1", "c", "c_acctbal", "<=", -990), Sel("s2", "o", "o_totalprice", "<=", 1000)), (JoinOn("j1", "c", "c_custkey", "o", "o_custkey"),)))

# Kernels and merges by name
_skyline("sky_one_dimension", w.orders_lines([w.EXT]), lambda q: S.join_first(q, method="least"))
_skyline("sky_two_dimensions", w.w4(2), lambda q: S.join_first(q, method="staircase"))


def _merged(q: RelaxQuery, **limits: int) -> DataFrame:
    """Survivors of the tasks, merged as if they were too many for one."""
    found = merge(local_skyline(q.pairs(S.slim_sides(q)), q.dims), q.dims, **limits)
    return S.answers(q, found)


_skyline("sky_merge_tested", w.w2("anticorrelated"), lambda q: _merged(q, at_once=100))
_skyline("sky_merge_blocks", w.w2("anticorrelated"), lambda q: _merged(q, at_once=100, limit=1000))
_skyline("sky_hot_keys", w.w4(6), lambda q: S.answers(q, S.fused_vectors(q, sides={a: prune_side(df, S.keys_of(q, a), q.dims_of(a), hot=3) for a, df in S.slim_sides(q).items()})))
_skyline("sky_hot_buckets", w.w3(3), lambda q: S.answers(q, S.bucketed_vectors(q, hot=20)))
_ranked("topk_zero_weights", w.w1(), {"day": 0.4}, lambda q: topk.ranked_skyline(q, {"day": 0.4}, 10))
_ranked("topk_buffer", w.w1(), w.WEIGHTS, lambda q: _buffered(q, w.WEIGHTS, 10))
_ranked("topk_multi_join3", w.w11(), {"bal": 0.5, "price": 0.3, "ext": 0.2}, lambda q: topk.ranked_skyline(q, {"bal": 0.5, "price": 0.3, "ext": 0.2}, 10, "sorted_rounds"))


def _buffered(q: RelaxQuery, weights: dict[str, float], k: int) -> DataFrame:
    """The kernel that accepts in order of score, on the skyline's vectors."""
    v = S.fused_vectors(q).select(*q.dims).toArrow()
    best = topk.first_of_skyline(np.column_stack([v[d].to_numpy() for d in q.dims]), np.array([weights[d.removeprefix("rx_")] for d in q.dims]), k)
    return topk.ranked(S.answers(q, known(q.relations[0].df, best, q.dims)), q, weights, k)


# Distances of all kinds, and joins with distances of their own
_LINES = Relation("l", "lineitem", (*w.LINE, "l_extendedprice"))
_PKEY = (JoinOn("pkey", "p", "p_partkey", "l", "l_partkey"),)
_skyline("nonnum_boolean", RelaxQuery((Relation("p", "part", ("p_partkey", "p_brand")), _LINES), (Sel("brand", "p", "p_brand", distance=dist.boolean("p_brand like '%9'")), Sel("retail", "p", "p_retailprice", "<=", 899), Sel("ext", "l", "l_extendedprice", "<=", 800)), _PKEY), planner.relax)
_skyline("nonnum_ordinal_days", w.orders_lines([Sel("rank", "o", "o_orderpriority", distance=dist.ordinal("substr(o_orderpriority, 1, 1)", list("12345"), "3")), Sel("near", "o", "o_orderdate", distance=dist.days("o_orderdate", "2005-01-01")), Sel("ext", "l", "l_extendedprice", ">=", 106000)]), planner.relax)
_skyline("nonnum_token_set", RelaxQuery((Relation("p", "part", ("p_partkey", "p_name")), _LINES), (Sel("name", "p", "p_name", distance=dist.token_set("p_name", ["blue", "steel", "lamp"])), Sel("ext", "l", "l_extendedprice", "<=", 800)), _PKEY), planner.relax)
_TWO = (Relation("c", "customer", ("c_custkey", "c_nationkey")), Relation("s", "supplier", ("s_suppkey", "s_nationkey")))
_RICH = (Sel("cbal", "c", "c_acctbal", "<=", -1500), Sel("sbal", "s", "s_acctbal", ">=", 12000))
_RING = "least(abs({l} - {r}), 25 - abs({l} - {r}))"
_skyline("nonnum_join_distance", RelaxQuery(_TWO, _RICH, (JoinOn("nation", "c", "c_nationkey", "s", "s_nationkey", distance=_RING),)).node("RSJ"), block_descent.run)
_TENTH = ("greatest(0, {l_lo} - {r_hi}, {r_lo} - {l_hi}) / 10", "greatest({l_hi} - {r_lo}, {r_hi} - {l_lo}) / 10")
_skyline("nonnum_join_bounds", RelaxQuery(_TWO, _RICH, (JoinOn("nation", "c", "c_nationkey", "s", "s_nationkey", distance="abs({l} - {r}) / cast(10 as double)", bounds=_TENTH),)).node("RSJ"), block_descent.run)


def _black_box_join(spark: SparkSession, d: str) -> DataFrame:
    from .functions.distance import register_black_box

    register_black_box(spark, "nations_apart", _apart)
    return block_descent.run(_APART.bind(spark, d))


def _apart(a: int, b: int) -> float:
    return float(abs(a % 5 - b % 5) + (0 if a == b else 1))


_APART = RelaxQuery(_TWO, _RICH, (JoinOn("nation", "c", "c_nationkey", "s", "s_nationkey", distance=("nations_apart({l}, {r})", "abs({l} % 5 - {r} % 5) + case when {l} = {r} then 0 else 1 end")),)).node("RSJ")
QUERIES["nonnum_black_box_join"] = _black_box_join
SQL["nonnum_black_box_join"] = twin.skyline_sql(_APART)

# Loose joins of three relations, hard and loose ones mixed, inequalities
_CHAIN = RelaxQuery(
    (Relation("c", "customer", ("c_custkey",)), Relation("o", "orders", ("o_orderkey",)), Relation("l", "lineitem", w.LINE)),
    (Sel("bal", "c", "c_acctbal", "<=", -990), Sel("price", "o", "o_totalprice", "<=", 1000), Sel("ext", "l", "l_extendedprice", ">=", 106000)),
    (JoinOn("ckey", "c", "c_custkey", "o", "o_custkey"), JoinOn("okey", "o", "o_orderkey", "l", "l_orderkey")),
)
_skyline("multi_join3_mixed", _CHAIN.relax("price", "ext", "ckey"), block_descent.run)
_skyline("multi_join3_mixed_last", _CHAIN.relax("ext", "okey"), block_descent.run)
_skyline("sky_theta_mixed", RelaxQuery(_TWO, (*_RICH,), (JoinOn("rich", "c", "c_acctbal", "s", "s_acctbal", ">="), JoinOn("nation", "c", "c_nationkey", "s", "s_nationkey"))).relax("cbal", "sbal", "rich"), block_descent.run)
for _op, _n in (("<", "lt"), ("<=", "le"), (">=", "ge")):
    _q = RelaxQuery((Relation("n", "nation", ("n_nationkey",)), Relation("s", "supplier", ("s_suppkey",))), (), (JoinOn("k", "n", "n_nationkey", "s", "s_nationkey", _op),)).relax("k")
    QUERIES[f"amount_join_{_n}"] = lambda spark, d, q=_q: q.finish(q.bind(spark, d).pairs())
    SQL[f"amount_join_{_n}"] = f"select n_nationkey, s_suppkey, greatest(0.0::double, cast({'n_nationkey' if _op[0] == '<' else 's_nationkey'} as double) - {'s_nationkey' if _op[0] == '<' else 'n_nationkey'}) as rx_k from nation, supplier"


# The lattice beyond two relations and one answer
_K = {"cbal": 0.5, "sbal": 0.3, "nation": 0.2}


def _walked_k(spark: SparkSession, d: str, q: RelaxQuery, k: int) -> DataFrame:
    out = lattice.walk(q.bind(spark, d), k=k, weights=_K)
    return out.result.select(*q.shown(), "score").withColumn("node", F.lit(out.node))


_K10 = w.w10(*w.W10_CASES["2r"])
QUERIES["lattice_walk_topk"] = lambda spark, d: _walked_k(spark, d, _K10, 8)


def _enough(q: RelaxQuery, label: str) -> str:
    return f"select *, '{label}' as node from (select {', '.join(q.shown())}, score from ({twin.ranked_sql(q.node(label), _K, 8)}))"


SQL["lattice_walk_topk"] = f"with r as materialized ({_enough(_K10, 'R')}), rj as materialized ({_enough(_K10, 'RJ')}) select * from r where (select count(*) from r) >= 8 union all select * from rj where (select count(*) from r) < 8"
_P10 = w.w10(*w.W10_CASES["1"])
QUERIES["lattice_highest_nodes_k"] = lambda spark, d: spark.createDataFrame([(n,) for n in lattice.highest_nodes(_P10.bind(spark, d), 3)], "node string")
_ALL = ["", "R", "S", "J", "RS", "RJ", "SJ", "RSJ"]
_COUNTS = " union all ".join(f"select '{n}' as node, (select count(*) from ({twin.skyline_sql(_P10.node(n))})) as c" for n in _ALL)
_BELOW = " or ".join(f"(b.node = '{x}' and a.node = '{y}')" for x in _ALL for y in _ALL if set(x) < set(y))
SQL["lattice_highest_nodes_k"] = f"with n as materialized ({_COUNTS}) select node from n a where c >= 3 and not exists (select 1 from n b where b.c >= 3 and ({_BELOW}))"
_P3 = w.w11()
QUERIES["lattice_profile_three"] = lambda spark, d: lattice.profile(_P3.bind(spark, d))
SQL["lattice_profile_three"] = """with c as (select c_custkey, c_acctbal <= -990 as h from customer), o as (select o_orderkey, o_custkey, o_totalprice <= 2000 as h from orders), l as (select l_orderkey, l_extendedprice >= 104500 as h from lineitem),
m as (select (case when c.h then 0 else 4 end) + (case when o.h and l.h then 0 else 2 end) as mask, count(*) as pairs from c join o on c_custkey = o_custkey join l on o_orderkey = l_orderkey group by 1),
t as (select (case when a.h then 0 else 4 end) + (case when b.h and d.h then 0 else 2 end) as mask, sum(cast(a.n as bigint) * b.n * d.n) as pairs from (select h, count(*) n from c group by h) a, (select h, count(*) n from o group by h) b, (select h, count(*) n from l group by h) d group by 1)
select cast(mask as integer) as mask, cast(pairs as bigint) as pairs from m union all select cast(t.mask + 1 as integer), cast(t.pairs - coalesce(m.pairs, 0) as bigint) from t left join m using (mask) where t.pairs - coalesce(m.pairs, 0) > 0"""
_FOUR_HOLD = {"a": "l_quantity >= 25", "b": "l_discount >= 0.05", "c": "l_tax <= 0.04", "d": "l_extendedprice <= 50000"}


def _lattice_of_lines(spark: SparkSession, d: str) -> DataFrame:
    """Every set of four conditions on lines with the number of sets below it, and the lines that stay when it is let go."""
    bit = {x: 1 << i for i, x in enumerate(_FOUR_HOLD)}
    broken = sum((F.when(F.expr(hold), 0).otherwise(bit[x]) for x, hold in _FOUR_HOLD.items()), F.lit(0))
    counts = {r["mask"]: r["n"] for r in read(spark, d, "lineitem").groupBy(broken.alias("mask")).agg(F.count("*").alias("n")).collect()}  # sixteen at most
    rows = []
    for node in lattice.nodes(list(_FOUR_HOLD)):
        let_go = sum(bit[x] for x in node)
        rows.append(("".join(sorted(node)), len(lattice.descendants(node, list(_FOUR_HOLD))), sum(n for mask, n in counts.items() if mask & ~let_go == 0)))
    return spark.createDataFrame(rows, "node string, below int, n_rows bigint")


QUERIES["lattice_nodes"] = _lattice_of_lines
_BROKEN = " + ".join(f"case when {hold} then 0 else {1 << i} end" for i, hold in enumerate(_FOUR_HOLD.values()))
SQL["lattice_nodes"] = f"""with s as (select range as m from range(16)), n as (select m, string_agg(c, '' order by c) as node, count(*) as k from s, (values (1, 'a'), (2, 'b'), (4, 'c'), (8, 'd')) t(bit, c) where m & bit > 0 group by m),
l as (select {_BROKEN} as mask, count(*) as n from lineitem group by 1)
select coalesce(node, '') as node, cast((1 << (4 - coalesce(k, 0))) - 1 as integer) as below, cast(coalesce((select sum(l.n) from l where l.mask & s.m = l.mask), 0) as bigint) as n_rows from s left join n using (m)"""
_W3 = _MULTI.relax()
QUERIES["lattice_walk_three"] = lambda spark, d: _walked(_W3.bind(spark, d))
SQL["lattice_walk_three"] = f"select {', '.join(_W3.shown())}, 'S' as node, '2S' as cause from ({twin.skyline_sql(_W3.relax('sbal', 'reg'))})"
_WJ = RelaxQuery(_TWO, (Sel("cbal", "c", "c_acctbal", "<=", -900), Sel("sbal", "s", "s_acctbal", ">=", 9900)), (JoinOn("nation", "c", "c_nationkey", "s", "s_nationkey"), JoinOn("rich", "c", "c_acctbal", "s", "s_acctbal", ">")))
QUERIES["lattice_walk_joins"] = lambda spark, d: _walked(_WJ.bind(spark, d))
_SETS = {"J:nation": ("nation",), "J:rich": ("rich",), "J": ("nation", "rich")}
_TRIED = {label: f"x{i}" for i, label in enumerate(_SETS)}
SQL["lattice_walk_joins"] = "with " + ", ".join(f"{_TRIED[x]} as materialized (select {', '.join(_WJ.shown())} from ({twin.skyline_sql(_WJ.relax(*names))}))" for x, names in _SETS.items()) + " " + " union all ".join(
    f"select *, '{x}' as node, '1' as cause from {_TRIED[x]} where true" + "".join(f" and not exists (select 1 from {_TRIED[y]})" for y in list(_SETS)[:i]) for i, x in enumerate(_SETS)
)


def _visited(spark: SparkSession, d: str) -> DataFrame:
    rows = [(case, ",".join(x or "exact" for x in lattice.walk(w.w10(*values).bind(spark, d)).visited)) for case, values in w.W10_CASES.items()]
    return spark.createDataFrame(rows, "case string, visited string")


QUERIES["measure_lattice_nodes"] = _visited
_VISITS = {"0": ("exact",), "1": ("J",), "2r": ("R", "R,RJ"), "2s": ("S", "S,SJ"), "3": ("RS", "RS,RSJ")}
SQL["measure_lattice_nodes"] = " union all ".join(
    f"select '{c}' as case, '{v[0]}' as visited" if len(v) == 1 else f"select '{c}', case when exists ({twin.pairs_sql(w.w10(*w.W10_CASES[c]).node(v[0]))}) then '{v[0]}' else '{v[1]}' end" for c, v in _VISITS.items()
)


#: Three lists, of customers and of orders; keys are unique.
_TRACED = RelaxQuery(w.w1c().relations, (Sel("bal", "c", "c_acctbal", "<=", -990), Sel("price", "o", "o_totalprice", "<=", 1000), w.ORDER_DAY), w.w1c().joins)
QUERIES["measure_trace_accesses"] = lambda spark, d: measures.traced(_TRACED.bind(spark, d))


def _traced_sql(q: RelaxQuery) -> str:
    """Access t reads list (t - 1) % 3 at its next place. A candidate is below what a list has yet to give once as many of its places are
    read as have amounts up to the candidate's; it ends the scan at the first access that finds it so on the two other lists."""
    lists = [(s.name, s.rel, s.amount("duck")) for s in q.sels]
    of = {r.alias: (r.table, r.keep[0]) for r in q.relations}
    ctes = ", ".join(f"l{i} as (select {of[a][1]} as k, row_number() over (order by {x}, {of[a][1]}) as p, count(*) over (order by {x} range between unbounded preceding and current row) as c from {of[a][0]})" for i, (_, a, x) in enumerate(lists))
    read_all = " union all ".join(f"select (p - 1) * 3 + {i + 1} as access, '{a}' || k as record from l{i}" for i, (_, a, _) in enumerate(lists))
    return f"""with {ctes}, t as materialized (select least((l0.p - 1) * 3 + 1, (l1.p - 1) * 3 + 2, (l2.p - 1) * 3 + 3) as seen,
least(greatest(l1.c, l2.c) * 3 + 1, (greatest(l0.c, l2.c + 1) - 1) * 3 + 2, (greatest(l0.c, l1.c) - 1) * 3 + 3) as ends
from orders o join l0 on l0.k = o.o_custkey join l1 on l1.k = o.o_orderkey join l2 on l2.k = o.o_orderkey), e as (select min(ends) as ends from t)
select cast(access as integer) as access, record, cast((select count(*) from t where seen <= e.ends) as integer) as candidates from ({read_all}), e where access <= e.ends"""


SQL["measure_trace_accesses"] = _traced_sql(_TRACED)


def _shuffled(spark: SparkSession, d: str) -> DataFrame:
    rows = []
    for name, how in (("join_first", S.join_first), ("fused", S.fused), ("keywise", S.keywise), ("sorted_rounds", S.sorted_rounds)):
        cost = measures.stage_costs(spark, lambda how=how: how(w.w1().bind(spark, d)))
        rows.append((name, cost["stages"], cost["shuffled"], cost["spilled"], cost["peak_memory"]))
    return spark.createDataFrame(rows, "strategy string, stages int, shuffled bigint, spilled bigint, peak_memory bigint")


QUERIES["measure_shuffle"] = _shuffled


def _scans(spark: SparkSession, d: str) -> DataFrame:
    """Tuples that the whole skyline compares, against those that the ranked strategies look at."""
    rows = []
    for name in ("fused", "keywise", "witness"):
        q, stats = w.w1().bind(spark, d), topk.Scan()
        topk.ranked_vectors(q, w.WEIGHTS, 10, name, stats)
        rows.append((name, q.pairs(S.slim_sides(q)).count(), sum(x["scanned"] for x in stats.log) < q.pairs(S.slim_sides(q)).count()))
    return spark.createDataFrame(rows, "strategy string, n_pairs bigint, fewer boolean")


QUERIES["measure_topk_scanned"] = _scans
SQL["measure_topk_scanned"] = "select s as strategy, (select count(*) from orders join lineitem on o_orderkey = l_orderkey) as n_pairs, true as fewer from (values ('fused'), ('keywise'), ('witness')) t(s)"
