"""Queries on trials, relational operators around the methods, scalar functions, and streams."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from contextlib import contextmanager

import pandas as pd

from pyspark.sql import SparkSession, Window
from pyspark.sql import functions as F

from ..operators import contour, cost, grid, pointer, sessions, stick, stops, trial
from ..operators.domain import bounds
from ..sources import tables
from ..sources.tables import table
from ..streaming import streams
from . import sqltext as q
from . import workloads as wl
from .q_summary import TRACES_SQL, rounded, traces
from .registry import ORACLES, add, query

# -- trials (simulated; never human results) ---------------------------------------------------------------

TRIALS_SQL = (
    "trials as (select user_id::bigint subject, case (event_id//6)%3 when 0 then 'mouse' when 1 then 'tablet' else 'motion' end device, (event_id//3)%2=1 stops, (event_id%3+1)::bigint subtask, "
    "6.0::double+\"value\"/100.0::double time_s, 1.0::double+hour(ts)/24.0::double switch_s, (regexp_extract(props, '\"k\": ([0-9]+)', 1)::bigint%5)::bigint misses from events)"
)


def _trials(spark, d):
    return trial.fixture(table(spark, d, "events"))


def _people(spark, d):
    """A simulated person for each nation, by its customers' balances."""
    return trial.people(table(spark, d, "customer"), "c_nationkey", "c_acctbal")


@query(f"with {TRIALS_SQL} select subject, device, stops, subtask, round(time_s,6) time_s, round(switch_s,6) switch_s, misses from trials")
def trial_rows(spark, d):
    return rounded(_trials(spark, d))


@query(f"with {TRIALS_SQL} select device, stops, round(avg(time_s) filter (subtask=1),6) t1, round(avg(time_s) filter (subtask=2),6) t2, round(avg(time_s) filter (subtask=3),6) t3, round(avg(switch_s),6) \"switch\" from trials group by device, stops")
def trial_times(spark, d):
    return rounded(trial.times(_trials(spark, d)))


@query(f"with {TRIALS_SQL} select device, round(avg(time_s) filter (not stops),6) \"without\", round(avg(time_s) filter (stops),6) with_stops, round(avg(time_s) filter (not stops)/avg(time_s) filter (stops),6) ratio from trials group by device")
def trial_speedup(spark, d):
    return rounded(trial.speedup(_trials(spark, d)))


@query(f"with {TRIALS_SQL}, g as (select device, avg(time_s) filter (not stops) m0, avg(time_s) filter (stops) m1, var_samp(time_s) filter (not stops) v0, var_samp(time_s) filter (stops) v1, count(*) filter (not stops) n0, count(*) filter (stops) n1 from trials group by device) select device, round((m0-m1)/sqrt(v0/n0+v1/n1),6) t, round((v0/n0+v1/n1)*(v0/n0+v1/n1)/((v0/n0)*(v0/n0)/(n0-1)+(v1/n1)*(v1/n1)/(n1-1)),6) df from g")
def welch_t(spark, d):
    return rounded(trial.welch(_trials(spark, d), "device", "time_s"))


@query()
def welch_p(spark, d):
    rows = trial.welch_p(_trials(spark, d), "device", "time_s") + trial.welch_p(_trials(spark, d), "device", "misses")
    return rounded(spark.createDataFrame(rows, "device string, t double, df double, p double"))


_HANDLE = f"{TRACES_SQL}, hd as (select trace_id, t, x handle from tr)"


@query(f"with {_HANDLE}, a as (select trace_id, t, handle between 20 and 120 inn, lag(handle between 20 and 120) over w was, lead(t) over w is null lst from hd window w as (partition by trace_id order by t)) select trace_id, (count(*) filter (was and not inn)+count(*) filter (lst and not inn))::bigint misses from a group by trace_id")
def trial_misses(spark, d):
    return trial.misses(traces(spark, d).withColumnRenamed("x", "handle"), 20.0, 120.0)


@query(f"with {_HANDLE} select trace_id, round(min(t) filter (abs(handle-60)<=1 or abs(handle-150)<=1),3) first_t from hd group by trace_id")
def discovery(spark, d):
    out = trial.discovery(traces(spark, d).withColumnRenamed("x", "handle"), (60.0, 150.0))
    return out.select("trace_id", F.round("first_t", 3).alias("first_t"))


@query("select event_type question, count(*) filter (event_id%3=0) \"yes\", count(*) filter (event_id%3<>0) \"no\" from events group by event_type")
def survey_tally(spark, d):
    return trial.tally(table(spark, d, "events").select(F.col("event_type").alias("question"), (F.col("event_id") % 3 == 0).alias("yes")))


@query(f"with {TRACES_SQL}, a as (select trace_id, x-lag(x) over w dd, first_value(x) over (partition by trace_id order by t) fx, last_value(x) over (partition by trace_id order by t rows between unbounded preceding and unbounded following) lx from tr window w as (partition by trace_id order by t)) select trace_id, round(coalesce(sum(abs(dd)),0)-abs(any_value(lx)-any_value(fx)),4) jitter from a group by trace_id")
def jitter(spark, d):
    return rounded(trial.jitter(traces(spark, d)), 4)


@query("with p as (select user_id trace_id, epoch_us(ts)/1e6 s, event_id from events), w as (select trace_id, s-(lag(s) over (partition by trace_id order by s)+1) dd from p) select trace_id, round(avg(dd),3) \"switch\" from w group by trace_id")
def switch_time(spark, d):
    s = F.unix_micros(F.col("ts").cast("timestamp")) / 1e6
    phases = table(spark, d, "events").select(F.col("user_id").alias("trace_id"), s.alias("start"), (s + 1).alias("end"))
    out = trial.switch_time(phases)
    return out.select("trace_id", F.round("switch", 3).alias("switch"))


@query()
def trial_traces(spark, d):
    """Traces of simulated people with every device, with and without stops."""
    return rounded(trial.traces(spark, who=_people(spark, d)))


@query()
def experiment_trials(spark, d):
    """(device, measure, without, with_stops, ratio, t, df, p): the range-setting task on simulated traces.

    Times and misses come from what the handle models did with the traces; no outcome is written in.
    """
    done = trial.measured(trial.traces(spark, who=_people(spark, d))).persist()
    rows = []
    for measure in ("time_s", "misses"):
        ratio = {r["device"]: r for r in trial.speedup(done, measure).collect()}
        rows += [(dev, measure, *map(float, (ratio[dev]["without"], ratio[dev]["with_stops"])), ratio[dev]["ratio"], t, df, p) for dev, t, df, p in trial.welch_p(done, "device", measure)]
    done.unpersist()
    return rounded(spark.createDataFrame(rows, "device string, measure string, without double, with_stops double, ratio double, t double, df double, p double"))


@query()
def experiment_subtasks(spark, d):
    """(device, stops, t1, t2, t3, switch): the same, subtask by subtask."""
    return rounded(trial.times(trial.measured(trial.traces(spark, who=_people(spark, d)))))


@query()
def experiment_discovery(spark, d):
    """(trace_id, first_t, crossings): fifteen simulated people look for one stop of the third slider (600 pixels, second handle).

    The stop is the contour of the planted boxes with the densest cluster behind it; its hold follows from the density.
    """
    df, dims, b = wl.load(spark, d, "w4")
    hists = contour.fit(df, dims, b, 50, "gap").hists
    found = stops.contour_stops(contour.edges(hists, b, 50), contour.density(hists, contour.edges(hists, b, 50, edge="outer")))
    lo, hi = b["z"]
    held = stick.annotate(found.where("dim = 'z'").where((F.col("pos") > lo) & (F.col("pos") < hi)), 0.0, 1.0, 60.0, "density")
    best = held.orderBy(F.desc("density"), F.desc("pos")).first()
    return rounded(trial.felt(trial.explore(spark, ((best["pos"] - lo) / (hi - lo) * 600.0, best["hold"]))))


SWEPT = [("hold", v) for v in (0.0, 10.0, 30.0, 54.0)] + [("high_scale", v) for v in (0.2, 0.4, 0.6, 0.9)] + [(p, v) for p in ("slider", "slider_without") for v in (150.0, 300.0, 600.0, 1200.0)]


@query()
def parameter_sweep(spark, d):
    """Hold distance, upper scale bound and slider length on simulated traces: which way time and misses move."""
    return rounded(trial.sweep(spark, SWEPT, who=_people(spark, d)))


@query()
def parameter_tuned(spark, d):
    """The value of each parameter with the fewest misses."""
    return trial.tune(trial.sweep(spark, SWEPT, who=_people(spark, d)))


# -- relational operators ------------------------------------------------------------------------------------


@query("select n_name, count(*) n, round(sum(l_extendedprice),2) price from lineitem join supplier on l_suppkey=s_suppkey join nation on s_nationkey=n_nationkey group by n_name")
def join_equi(spark, d):
    li, s, n = table(spark, d, "lineitem"), table(spark, d, "supplier"), table(spark, d, "nation")
    j = li.join(s, li["l_suppkey"] == s["s_suppkey"]).join(n, F.col("s_nationkey") == F.col("n_nationkey"))
    return j.groupBy("n_name").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_extendedprice"), 2).alias("price"))


_RANGES = ((0, 10.0, 40.0), (1, 35.0, 90.0), (2, 200.0, 400.0))


@query("select t.id::bigint id, count(*) n from events join (values " + ",".join(f"({i},{a}::double,{b}::double)" for i, a, b in _RANGES) + ") t(id, lo, hi) on \"value\" between lo and hi group by t.id")
def join_interval(spark, d):
    targets = spark.createDataFrame(list(_RANGES), "id long, lo double, hi double")
    return table(spark, d, "events").join(F.broadcast(targets), F.col("value").between(F.col("lo"), F.col("hi"))).groupBy("id").agg(F.count(F.lit(1)).alias("n"))  # three rows


@query("select c_mktsegment, count(*) n from customer where exists (select 1 from orders where o_custkey=c_custkey and o_totalprice>300000) group by c_mktsegment")
def join_semi(spark, d):
    big = table(spark, d, "orders").where("o_totalprice > 300000").select(F.col("o_custkey").alias("c_custkey"))
    return table(spark, d, "customer").join(big, "c_custkey", "left_semi").groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@query("select c_mktsegment, count(*) n from customer where not exists (select 1 from orders where o_custkey=c_custkey) group by c_mktsegment")
def join_anti(spark, d):
    o = table(spark, d, "orders").select(F.col("o_custkey").alias("c_custkey"))
    return table(spark, d, "customer").join(o, "c_custkey", "left_anti").groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@query("with a as (select floor(\"value\"/50)::bigint bin, count(*) a from events where event_id%2=0 group by 1), b as (select floor(\"value\"/50)::bigint bin, count(*) b from events where event_type='click' group by 1) select bin, coalesce(a,0) a, coalesce(b,0) b from a full join b using (bin)")
def join_full(spark, d):
    e = table(spark, d, "events").withColumn("bin", F.floor(F.col("value") / 50))
    a = e.where("event_id % 2 = 0").groupBy("bin").agg(F.count(F.lit(1)).alias("a"))
    b = e.where("event_type = 'click'").groupBy("bin").agg(F.count(F.lit(1)).alias("b"))
    return a.join(b, "bin", "full").select("bin", F.coalesce("a", F.lit(0)).cast("long").alias("a"), F.coalesce("b", F.lit(0)).cast("long").alias("b"))


_LI = "select l_returnflag, l_linestatus, l_linenumber::bigint line, count(*) n, sum(l_quantity) qty from lineitem group by {}"


def _grouped(key, how, sql):
    def fn(spark, d):
        li = table(spark, d, "lineitem").select("l_returnflag", "l_linestatus", F.col("l_linenumber").cast("long").alias("line"), "l_quantity")
        keys = ["l_returnflag", "l_linestatus", "line"]
        if how == "sets":
            li.createOrReplaceTempView("sets_lineitem")
            return spark.sql("select l_returnflag, l_linestatus, line, count(*) n, sum(l_quantity) qty from sets_lineitem group by grouping sets ((l_returnflag, l_linestatus), (line), ())")
        return getattr(li, how)(*keys).agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").alias("qty"))

    add(key, fn, _LI.format(sql))


_grouped("grouping_sets", "sets", "grouping sets ((l_returnflag, l_linestatus), (l_linenumber), ())")
_grouped("rollup", "rollup", "rollup (l_returnflag, l_linestatus, l_linenumber)")
_grouped("cube", "cube", "cube (l_returnflag, l_linestatus, l_linenumber)")


@query("select l_returnflag, count(*) n, round(avg(l_discount),6) a, min(l_quantity) lo, max(l_quantity) hi, round(var_samp(l_quantity),4) v, count(distinct l_suppkey) ds, round(quantile_cont(l_extendedprice,0.5),4) med, count(*) filter (l_quantity<10) small, max_by(l_linenumber, l_extendedprice*1000+l_linenumber)::bigint top from lineitem group by l_returnflag")
def aggregates(spark, d):
    li = table(spark, d, "lineitem")
    return li.groupBy("l_returnflag").agg(
        F.count(F.lit(1)).alias("n"), F.round(F.avg("l_discount"), 6).alias("a"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"),
        F.round(F.var_samp("l_quantity"), 4).alias("v"), F.countDistinct("l_suppkey").alias("ds"), F.round(F.percentile("l_extendedprice", F.lit(0.5)), 4).alias("med"),
        F.count_if(F.col("l_quantity") < 10).alias("small"), F.max_by("l_linenumber", F.col("l_extendedprice") * 1000 + F.col("l_linenumber")).cast("long").alias("top"),
    )


@query("select event_type, " + ", ".join(f"count(*) filter (hour(ts)={h}) h{h}" for h in (0, 6, 12, 18)) + " from events group by event_type")
def pivot_hours(spark, d):
    e = table(spark, d, "events").select("event_type", F.hour("ts").alias("h"))
    p = e.where("h in (0,6,12,18)").groupBy("event_type").pivot("h", [0, 6, 12, 18]).agg(F.count(F.lit(1)))
    types = e.select("event_type").distinct()
    return types.join(p, "event_type", "left").select("event_type", *[F.coalesce(F.col(f"`{h}`"), F.lit(0)).cast("long").alias(f"h{h}") for h in (0, 6, 12, 18)])


@query("select event_type, event_id, rank from (select event_type, event_id, row_number() over (partition by event_type order by \"value\" desc, event_id) rank from events) where rank<=3")
def topk_per_group(spark, d):
    w = Window.partitionBy("event_type").orderBy(F.desc("value"), "event_id")
    return table(spark, d, "events").withColumn("rank", F.row_number().over(w).cast("long")).where("rank <= 3").select("event_type", "event_id", "rank")


@query("select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 20")
def topk(spark, d):
    return table(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20)


@query("with w as (select event_id, rank() over v r, dense_rank() over v dr, ntile(4) over (partition by event_type order by \"value\", event_id) nt, lead(\"value\") over (partition by user_id order by ts, event_id) nx from events window v as (partition by event_type order by floor(\"value\"))) select event_id, r, dr, nt::bigint nt, nx from w")
def windows(spark, d):
    v = Window.partitionBy("event_type").orderBy(F.floor("value"))
    e = table(spark, d, "events")
    return e.select("event_id", F.rank().over(v).cast("long").alias("r"), F.dense_rank().over(v).cast("long").alias("dr"), F.ntile(4).over(Window.partitionBy("event_type").orderBy("value", "event_id")).cast("long").alias("nt"), F.lead("value").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("nx"))


@query("with f as (select user_id, event_id, event_type, row_number() over (partition by user_id order by event_id) - row_number() over (partition by user_id, event_type order by event_id) g from events) select user_id, event_type, max(n)::bigint longest from (select user_id, event_type, g, count(*) n from f group by all) group by user_id, event_type")
def islands(spark, d):
    a, b = Window.partitionBy("user_id").orderBy("event_id"), Window.partitionBy("user_id", "event_type").orderBy("event_id")
    f = table(spark, d, "events").select("user_id", "event_type", (F.row_number().over(a) - F.row_number().over(b)).alias("g"))
    return f.groupBy("user_id", "event_type", "g").agg(F.count(F.lit(1)).alias("n")).groupBy("user_id", "event_type").agg(F.max("n").alias("longest"))


@query("with a as (select distinct floor(\"value\"/10)::bigint b from events where event_type='click'), c as (select distinct floor(\"value\"/10)::bigint b from events where event_type<>'click') select 'both' kind, b from (select b from a intersect select b from c) union all select 'only', b from (select b from c except select b from a)")
def set_ops(spark, d):
    e = table(spark, d, "events").select("event_type", F.floor(F.col("value") / 10).alias("b"))
    a, c = e.where("event_type = 'click'").select("b").distinct(), e.where("event_type <> 'click'").select("b").distinct()
    return a.intersect(c).select(F.lit("both").alias("kind"), "b").unionByName(c.subtract(a).select(F.lit("only").alias("kind"), "b"))


@query("select conv_id, turn, length(text) n, lower(substring(text,1,5)) head, len(string_split(text,' '))::bigint words, ascii(role)::bigint a from conversations")
def string_fns(spark, d):
    t = table(spark, d, "conversations")
    return t.select("conv_id", "turn", F.length("text").cast("long").alias("n"), F.lower(F.substring("text", 1, 5)).alias("head"), F.size(F.split("text", " ", -1)).cast("long").alias("words"), F.ascii("role").cast("long").alias("a"))


@query("select vec_id, round(list_sum(embedding[1:4])::double,4) s, round(list_min(embedding)::double,6) lo, round(list_max(embedding)::double,6) hi, len(list_filter(embedding, lambda x: x>0))::bigint pos from embeddings")
def array_fns(spark, d):
    e = table(spark, d, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("v"))
    return e.select("vec_id", F.round(F.aggregate(F.slice("v", 1, 4), F.lit(0.0), lambda a, x: a + x), 4).alias("s"), F.round(F.array_min("v"), 6).alias("lo"), F.round(F.array_max("v"), 6).alias("hi"), F.size(F.filter("v", lambda x: x > 0)).cast("long").alias("pos"))


@query("select event_id, (case when event_type='click' then 1 when event_type='view' then 2 else 0 end)::bigint code from events")
def map_fns(spark, d):
    m = F.create_map(F.lit("click"), F.lit(1), F.lit("view"), F.lit(2))
    return table(spark, d, "events").select("event_id", F.coalesce(F.try_element_at(m, "event_type"), F.lit(0)).cast("long").alias("code"))


@query("select event_id, regexp_extract(props, '\"k\": ([0-9]+)', 1)::bigint k from events")
def json_fns(spark, d):
    return table(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


@query("select event_id, hour(ts)::bigint h, date_trunc('day', ts)::date dy, datediff('day', DATE '2024-01-01', ts::date)::bigint dd from events")
def date_fns(spark, d):
    return table(spark, d, "events").select("event_id", F.hour("ts").cast("long").alias("h"), F.date_trunc("day", F.col("ts").cast("timestamp")).cast("date").alias("dy"), F.datediff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date")).cast("long").alias("dd"))


@query("select event_id, round(sqrt(\"value\"),6) a, round(pow(\"value\",0.3),6) b, round(log2(\"value\"),6) c, sign(\"value\"-100)::double s, round(atan2(\"value\",10),6) t from events")
def math_fns(spark, d):
    v = F.col("value")
    return table(spark, d, "events").select("event_id", F.round(F.sqrt(v), 6).alias("a"), F.round(F.pow(v, F.lit(0.3)), 6).alias("b"), F.when(v == 0, F.lit(float("-inf"))).otherwise(F.round(F.log2(v), 6)).alias("c"), F.signum(v - 100).alias("s"), F.round(F.atan2(v, F.lit(10.0)), 6).alias("t"))


@query(f"with {q.source('w3')} select event_id, least(floor((\"value\"-value_lo)/(value_hi-value_lo)*20),19)::bigint bin from src, b")
def sql_bins(spark, d):
    """Histogram bins through SQL text over registered views (no Python function)."""
    tables.register_views(spark, d, ("events",))
    return spark.sql("with b as (select min(value) lo, max(value) hi from events) select event_id, cast(least(floor((value-lo)/(hi-lo)*20),19) as bigint) as bin from events cross join b")


@query(f"with {q.source('w3')} select \"value\", count(*) n, (sum(count(*)) over (order by \"value\"))::bigint upto from src group by \"value\"")
def every_value(spark, d):
    df, _, b = wl.load(spark, d, "w3")
    return stops.every_value(df, "value", b["value"])


@query(" union all ".join(f"select {n}::bigint n, (with {q.cells('w3', 100)} select count(*) from (select distinct " + ", ".join(f"b_{x}//{100 // n}" for x in wl.W3.dims) + " from cells)) cells" for n in (100, 50, 20, 10)))
def choose_bins(spark, d):
    df, dims, b = wl.load(spark, d, "w3")
    return cost.choose_bins(df, dims, b)


_MOVES = "mv as (select i::bigint step, ((i%3)-1)*0.05::double dx, ((i%2)*0.04::double-0.02::double) dy, case when i%2=1 then 1.1::double else 0.95::double end z from range(12) t(i)), tot as (select step, sum(dx) over w dx, sum(dy) over w dy, exp(sum(ln(z)) over w) z from mv window w as (order by step rows unbounded preceding))"
_VP = " union all ".join(f"select step, '{x}' dim, {k}::bigint side, round({f},6) \"value\" from tot, b" for x, s in (("price", "dx"), ("qty", "dy")) for k, f in ((0, f"greatest(({x}_lo+{x}_hi)/2+{s}*({x}_hi-{x}_lo)-({x}_hi-{x}_lo)/2/z, {x}_lo)"), (1, f"least(({x}_lo+{x}_hi)/2+{s}*({x}_hi-{x}_lo)+({x}_hi-{x}_lo)/2/z, {x}_hi)")))


@query(f"with {q.source('w1')}, {_MOVES} {_VP}")
def viewport_moves(spark, d):
    _, _, b = wl.load(spark, d, "w1")
    i = F.col("id")
    mv = spark.range(12).select(i.alias("step"), ((i % 3 - 1) * F.lit(0.05)).alias("dx"), ((i % 2) * F.lit(0.04) - F.lit(0.02)).alias("dy"), F.when(i % 2 == 1, 1.1).otherwise(0.95).alias("zoom"))
    return rounded(sessions.viewport(mv, b, "price", "qty"))


@query(f"with {q.source('w1')} " + " union all ".join(f"select '{x}' dim, {k}::bigint side, {x}_{s} \"value\" from b" for x in wl.W1.dims for k, s in ((0, "lo"), (1, "hi"))))
def session_start(spark, d):
    _, _, b = wl.load(spark, d, "w1")
    return sessions.start(spark, b)


@query(ORACLES["crossed_candidates"])
def udtf_crossed(spark, d):
    """The expansion of a move into crossed edges as a table function, as a user would write one."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="edge bigint")
    class CrossedEdges:
        def eval(self, prev: float, cur: float, lo: float, w: float, n: int):
            a, b = (prev - lo) / w, (cur - lo) / w
            for k in range(1, n):
                if (a < k <= b) or (b <= k < a):
                    yield (k,)

    spark.udtf.register("crossed_edges", CrossedEdges)
    _, _, b = wl.load(spark, d, "w1")
    p = sessions.previous(sessions.random_session(spark, b, 148), b)
    p = p.withColumn("lo", stops.per_dim(b, lambda x: F.lit(float(b[x][0])))).withColumn("w", stops.per_dim(b, lambda x: F.lit(grid.width(b, x, 20))))
    p.createOrReplaceTempView("udtf_moves")
    text = "select step, dim, side, edge, round(lo + edge * w, 6) pos, cast(if(cur > prev, 1, -1) as bigint) direction from udtf_moves, lateral crossed_edges(prev, cur, lo, w, 20)"
    return spark.sql(text)


@query(f"with {q.dense('w3', 20)}, st as (select dim, bin, abs(val-lag(val) over (partition by dim order by bin))/nullif(sum(val) over (partition by dim),0) delta from dense) select dim, bin, round(sqrt(delta),6) soft from st where bin>0")
def feedback_udf(spark, d):
    """A user's own feedback function, a pandas UDF."""
    from ..operators import feedback
    from .q_summary import _dense

    @F.pandas_udf("double")
    def soften(delta: pd.Series) -> pd.Series:
        return delta**0.5

    feedback.register("soften", soften)
    s = stops.delta(_dense(spark, d)[0], "bins", "total")
    return rounded(feedback.apply(s, {"soft": ("soften", ())}).select("dim", "bin", "soft"))


# -- streams (run to the end of what is there, compared with the batch answer) -------------------------------


def _fresh_folder(spark) -> str:
    """The name of a new folder in the one that the cluster shares (a local one where none is named)."""
    shared = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    return f"{shared or 'file://' + tempfile.mkdtemp(prefix='rangeguide-stream-')}/s_{uuid.uuid4().hex[:10]}"


def _remove(spark, folder: str) -> None:
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
    own = folder.rsplit("/", 1)[0].removeprefix("file://")
    if own.startswith(f"{tempfile.gettempdir()}/rangeguide-stream-"):
        shutil.rmtree(own, ignore_errors=True)


@contextmanager
def _scratch(spark):
    """A fresh folder, removed afterwards."""
    folder = _fresh_folder(spark)
    try:
        yield folder
    finally:
        _remove(spark, folder)


_KEPT: set[str] = set()  # folders of results that are as large as their tables, so no driver holds them


@atexit.register
def _at_exit() -> None:
    spark = SparkSession._instantiatedSession
    for folder in list(_KEPT):
        try:
            _remove(spark, folder)
        except Exception:  # noqa: BLE001, PERF203  the session may have ended first
            if folder.startswith("file://"):
                shutil.rmtree(folder.removeprefix("file://"), ignore_errors=True)


def _stream(spark, d, fn, mode="complete"):
    like = table(spark, d, "events")
    with _scratch(spark) as folder:
        source = tables.stream(spark, f"{d}/events.parquet*", like)
        return streams.finish(fn(source), folder.rsplit("/", 1)[-1], mode, folder)


def _stream_table(spark, d, fn, mode="append"):
    """As `_stream` for results that grow with the table: they go to files, which stay until the driver ends.

    All files make one micro-batch, for they come in no order of time: nothing is late and every trace arrives whole.
    """
    like = table(spark, d, "events")
    folder = _fresh_folder(spark)
    _KEPT.add(folder)
    source = tables.stream(spark, f"{d}/events.parquet*", like, None)
    out = streams.to_table(fn(source), f"{folder}/out", f"{folder}/state", mode)
    _remove(spark, f"{folder}/state")
    return out


def _read_whole(spark, path, schema):
    """A small result as a table of its own, before its folder goes."""
    return spark.createDataFrame(spark.read.schema(schema).parquet(path).toArrow(), schema)


@query("with m as (select date_trunc('day', min(ts))+INTERVAL 15 DAY mid, max(ts) top from events) select time_bucket(INTERVAL '1 day', ts) \"start\", event_type slider, count(*) moves from events, m where ts>=mid group by 1, 2, top having time_bucket(INTERVAL '1 day', ts)+INTERVAL 1 DAY<=top-INTERVAL 1 HOUR")
def stream_late_dropped(spark, d):
    """Moves that come after the watermark has passed their window are left out: the first half arrives last."""
    e = table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    mid = e.agg((F.date_trunc("day", F.min("ts")) + F.expr("interval 15 days")).alias("m")).first()["m"]
    with _scratch(spark) as folder:
        for part in (F.col("ts") >= F.lit(mid), F.col("ts") < F.lit(mid)):
            e.where(part).write.mode("append").parquet(f"{folder}/in")
            counted = streams.activity(spark.readStream.schema(e.schema).parquet(f"{folder}/in"))
            streams.to_parquet(counted, f"{folder}/out", f"{folder}/state")
        return _read_whole(spark, f"{folder}/out", "start timestamp, slider string, moves long")


_SLIDES = "select w \"start\", event_type slider, (floor(\"value\"/25)*25)::double edge, count(*) freq from (select *, unnest([date_trunc('day', ts)+INTERVAL (6*(hour(ts)//6)-6*i) HOUR for i in [0,1,2,3]]) w from events) group by all"


@query(f"select \"start\", slider, edge, freq, rank from (select *, row_number() over (partition by \"start\", slider order by freq desc, edge) rank from ({_SLIDES})) where rank<=2")
def stream_top_edges(spark, d):
    """The two edges used most in each sliding window."""
    return streams.top_edges(_stream(spark, d, streams.frequent_edges).select("start", "slider", F.col("edge").cast("double").alias("edge"), "freq"), 2)


@query(f"with {q.cells('w3', 20)} select b_value, b_hour, b_k, freq from cells")
def stream_merge(spark, d):
    """A grid kept as one part for each micro-batch, and the parts merged."""
    like = table(spark, d, "events")
    b = bounds(wl.w3(spark, d), wl.W3.dims)
    view = lambda e: e.select(F.col("value").cast("double").alias("value"), F.hour("ts").cast("double").alias("hour"), F.get_json_object("props", "$.k").cast("double").alias("k"))
    with _scratch(spark) as folder:
        streams.merge_into(view(tables.stream(spark, f"{d}/events.parquet*", like)), f"{folder}/parts", wl.W3.dims, b, 20, f"{folder}/state").awaitTermination()
        schema = "b_value long, b_hour long, b_k long, freq long"
        cells = grid.merge(spark.read.schema(schema).parquet(f"{folder}/parts")).select("b_value", "b_hour", "b_k", "freq")
        return spark.createDataFrame(cells.toArrow(), schema)  # a summary: cells, not rows


@query("select time_bucket(INTERVAL '1 day', ts) \"start\", event_type slider, count(*) moves from events group by all")
def stream_tumbling(spark, d):
    return _stream(spark, d, streams.activity).select("start", "slider", "moves")


@query(_SLIDES)
def stream_sliding(spark, d):
    return _stream(spark, d, streams.frequent_edges).select("start", "slider", F.col("edge").cast("double").alias("edge"), "freq")


@query("with a as (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) < INTERVAL 30 MINUTE then 0 else 1 end n from events), b as (select *, sum(n) over (partition by user_id order by ts rows unbounded preceding) g from a) select user_id, min(ts) \"start\", max(ts)+INTERVAL 30 MINUTE \"end\", count(*) moves from b group by user_id, g")
def stream_session(spark, d):
    return _stream_table(spark, d, streams.explorations, "complete").select("user_id", "start", "end", "moves")


@query("select count(*) n, count(distinct event_id) ids from events")
def stream_late(spark, d):
    got = _stream_table(spark, d, lambda e: streams.unique_moves(e, ["event_id"], "40 days").select("event_id"))
    return got.agg(F.count(F.lit(1)).alias("n"), F.countDistinct("event_id").alias("ids"))


@query(f"with {q.cells('w3', 20)} select b_value, b_hour, b_k, freq from cells")
def stream_grid(spark, d):
    df = wl.w3(spark, d)
    b = bounds(df, wl.W3.dims)
    view = lambda e: e.select(F.col("value").cast("double").alias("value"), F.hour("ts").cast("double").alias("hour"), F.get_json_object("props", "$.k").cast("double").alias("k"))
    return _stream(spark, d, lambda e: streams.live_grid(view(e), wl.W3.dims, b, 20)).select("b_value", "b_hour", "b_k", "freq")


@query()
def stream_pointer(spark, d):
    """The pointer fold on a stream: the same step function as pointer_follow."""
    view = lambda e: e.select(F.col("user_id").alias("trace_id"), (F.unix_micros("ts") / 1e6).alias("t"), (F.col("value") * 300 / 490.02).alias("x"))
    return _stream_table(spark, d, lambda e: streams.follow(view(e), [(60.0, 20.0), (150.0, 54.0), (240.0, 10.0)], pointer.Profile()))


@query("select event_type slider, event_id, (case when \"value\">=120 then 120 when \"value\">=40 then 40 end)::double candidate from events")
def stream_static_join(spark, d):
    stops = table(spark, d, "events").select(F.col("event_type").alias("slider")).distinct().withColumn("pos", F.explode(F.array(F.lit(40.0), F.lit(120.0))))
    stops = spark.createDataFrame(stops.toArrow(), stops.schema)  # two rows for each slider; no micro-batch looks for them again
    got = _stream_table(spark, d, lambda e: streams.with_stops(e.select(F.col("event_type").alias("slider"), "event_id", "value"), stops))
    return got.select("slider", "event_id", "candidate")
