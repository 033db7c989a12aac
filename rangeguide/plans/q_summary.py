"""Queries on domains, codes, grids, exact answers, samples, sessions and stops."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import encode
from ..operators import answer, domain, feedback, grid, measures, motion, pointer, quality, sample, sessions, stick, stops
from ..sources.tables import table
from . import dialect, sqltext as q
from . import workloads as wl
from .registry import add, query

R = 6


def rounded(df: DataFrame, digits: int = R) -> DataFrame:
    """Doubles rounded for comparison with other engines."""
    return df.select(*[F.round(c, digits).alias(c) if t == "double" else F.col(c) for c, t in df.dtypes])


def rcols(*cols: str, digits: int = R) -> str:
    return ", ".join(f'round({c}::double, {digits}) "{c}"' for c in cols)


# -- domains and codes -----------------------------------------------------------------------------------


@query(f"with {q.source('w1')} select 'price' dim, price_lo lo, price_hi hi, (select count(*) from src) n, 0::bigint nulls from b union all select 'qty', qty_lo, qty_hi, (select count(*) from src), 0 from b union all select 'ship_day', ship_day_lo, ship_day_hi, (select count(*) from src), 0 from b")
def domain_bounds(spark, d):
    return domain.bounds_table(wl.w1(spark, d), wl.W1.dims)


@query("with src as (" + wl.W3.sql + ') select \'value\' dim, round(quantile_cont("value", 0.01), 6) lo, round(quantile_cont("value", 0.99), 6) hi from src union all select \'k\', round(quantile_cont(k, 0.01), 6), round(quantile_cont(k, 0.99), 6) from src')
def trimmed_bounds(spark, d):
    return rounded(domain.trimmed_table(wl.w3(spark, d), ("value", "k"), 0.01, exact=True))


@query("select event_type, count(*) n, min(code)::bigint code from (select event_type, dense_rank() over (order by event_type)-1 code from events) group by event_type")
def rank_code(spark, d):
    return encode.rank_code(table(spark, d, "events").select("event_type"), "event_type", "code").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.min("code").alias("code"))


@query("select o_orderpriority, ((ascii(substring(o_orderpriority,1,1))*256+ascii(substring(o_orderpriority,2,1)))*256+ascii(substring(o_orderpriority,3,1)))::double code, count(*) n from orders group by all")
def prefix_code(spark, d):
    return table(spark, d, "orders").groupBy("o_orderpriority", encode.prefix_code(F.col("o_orderpriority")).alias("code")).agg(F.count(F.lit(1)).alias("n"))


@query("select event_id, datediff('day', DATE '1995-01-01', ts::date)::double \"day\", round((epoch_us(ts)-epoch_us(TIMESTAMP '1995-01-01'))/1e6::double, 3) sec from events")
def time_code(spark, d):
    e = table(spark, d, "events")
    return e.select("event_id", encode.time_code(F.col("ts"), "day").alias("day"), F.round(encode.time_code(F.col("ts"), "second"), 3).alias("sec"))


@query("select floor(o_custkey/1000)::bigint part, count(*) n, sum((((o_custkey % 2147483648)*2654435761+42) % 4294967296)::bigint)::bigint s from orders group by all")
def portable_hash(spark, d):
    return table(spark, d, "orders").groupBy(F.floor(F.col("o_custkey") / 1000).alias("part")).agg(F.count(F.lit(1)).alias("n"), F.sum(encode.portable_hash(F.col("o_custkey"))).alias("s"))


@query("select source, round((case when source>='src1' then 1 else 0 end)+(case when source>='src2' then 1 else 0 end)+(case when source>='src5' then 1 else 0 end)+(('0x'||substr(md5(source),1,8))::bigint%1000000)/1e6::double,6) code from (select distinct source from documents)")
def bucket_hash(spark, d):
    t = table(spark, d, "documents").select("source")
    return rounded(t.distinct().select("source", encode.bucket_hash(F.col("source"), ["src1", "src2", "src5"]).alias("code")))


_Z = ", ".join(f"round(avg((\"{c}\"-{c}_lo)/({c}_hi-{c}_lo)),6) {c}" for c in wl.W1.dims)


@query(f"with {q.source('w1')} select {_Z} from src, b")
def normalise_minmax(spark, d):
    df = domain.normalise(wl.w1(spark, d), wl.W1.dims, "minmax")
    return rounded(df.agg(*[F.avg(f"z_{c}").alias(c) for c in wl.W1.dims]))


_M = ", ".join(f"avg({c}) a_{c}, stddev_pop({c}) s_{c}" for c in wl.W1.dims)
_T = ", ".join(f"round(max(({c}-a_{c})/s_{c}),6) {c}" for c in wl.W1.dims)


@query(f"with src as ({wl.W1.sql}), m as (select {_M} from src) select {_T} from src, m")
def normalise_zscore(spark, d):
    df = domain.normalise(wl.w1(spark, d), wl.W1.dims, "zscore")
    return rounded(df.agg(*[F.max(f"z_{c}").alias(c) for c in wl.W1.dims]))


@query(f"with {q.source('w1')}, {q.spine('w1', 20)} select dim, bin, round(\"left\",6) \"left\", round(\"right\",6) \"right\" from spine")
def bin_edges(spark, d):
    _, _, b = wl.load(spark, d, "w1")
    return rounded(grid.edges(spark, b, 20))


# -- grids ---------------------------------------------------------------------------------------------


def _cells(spark, d, w, n, payload=()):
    df, dims, b = wl.load(spark, d, w)
    return grid.build(df, dims, b, n, payload), dims, b


def _grid_query(w, n):
    dims = wl.LOADS[w].dims
    keys = ", ".join(f"b_{x}" for x in dims)
    add(f"grid_{w}_{n}", lambda spark, d: _cells(spark, d, w, n)[0], f"with {q.cells(w, n)} select {keys}, freq from cells")


for _w, _n in (("w1", 20), ("w1", 50), ("w2", 20), ("w2", 50), ("w3", 20), ("w3", 50), ("w4", 20), ("w6", 20)):
    _grid_query(_w, _n)


@query(f"with {q.cells('w1', 20)} select b_price, b_qty, b_ship_day, freq, " + ", ".join(f"round({q.left(c, 20)},6) left_{c}" for c in wl.W1.dims) + " from cells, b")
def grid_anchored(spark, d):
    cells, dims, b = _cells(spark, d, "w1", 20)
    return rounded(grid.anchored(cells, dims, b, 20))


@query(f"with {q.cells('w3', 20, ', sum(event_id::double) sum_event_id, sum(event_id::double*event_id) sq_event_id, min(event_id)::double min_event_id, max(event_id)::double max_event_id')} select * from cells")
def grid_payload(spark, d):
    return _cells(spark, d, "w3", 20, ("event_id",))[0]


@query(f"with {q.cells('w1', 20)} select b_price, b_qty, b_ship_day, freq from cells")
def grid_merge(spark, d):
    df, dims, b = wl.load(spark, d, "w1")
    cut = sum(b["qty"]) / 2
    return grid.merge(grid.build(df.where(F.col("qty") < cut), dims, b, 20), grid.build(df.where(F.col("qty") >= cut), dims, b, 20))


@query(f"with {q.cells('w1', 40)} select b_price//2 b_price, b_qty//2 b_qty, b_ship_day//2 b_ship_day, sum(freq)::bigint freq from cells group by 1,2,3")
def grid_coarsen(spark, d):
    cells, dims, _ = _cells(spark, d, "w1", 40)
    return grid.coarsen(cells, dims, 2)


@query(f"with {q.cells('w1', 20)} select b_price, b_qty, sum(freq)::bigint freq from cells group by all")
def grid_project(spark, d):
    cells, _, _ = _cells(spark, d, "w1", 20)
    return grid.project(cells, ("price", "qty"))


@query(f"with {q.cells('w1', 20)} select ((b_price*20+b_qty)*20+b_ship_day)::bigint cell, freq from cells")
def grid_packed(spark, d):
    cells, dims, _ = _cells(spark, d, "w1", 20)
    return cells.select(grid.pack(dims, 20).alias("cell"), "freq")


@query(f"with {q.source('w1')}, g as (select {q.bin_of('price', 10)} b_price, {q.bin_of('qty', 25)} b_qty from src, b) select b_price, b_qty, count(*) freq from g group by all")
def grid_mixed_bins(spark, d):
    df, _, b = wl.load(spark, d, "w1")
    return grid.build(df, ("price", "qty"), b, {"price": 10, "qty": 25})


@query(f"with {q.cells('w1', 20)} select b_price, b_qty, b_ship_day, sum(freq)::bigint freq from cells group by cube (b_price, b_qty, b_ship_day) having grouping(b_price)+grouping(b_qty)+grouping(b_ship_day)=1")
def grid_cube2d(spark, d):
    cells, dims, _ = _cells(spark, d, "w1", 20)
    keys = [f"b_{x}" for x in dims]
    lost = sum((F.grouping(k) for k in keys[1:]), F.grouping(keys[0]))
    return cells.cube(*keys).agg(F.sum("freq").alias("freq"), lost.alias("lost")).where("lost = 1").drop("lost")


@query()
def grid_depth(spark, d):
    """Equal-depth bins: cuts come from sketches, so another engine's bins may differ."""
    df, dims, _ = wl.load(spark, d, "w3")
    return grid.build_by_depth(df, dims, grid.depth_bounds(df, dims, 10))


# -- answers from a grid -----------------------------------------------------------------------------------

_WEIGHTS = {"overlap": (lambda x, n: q.cover(x, n), "overlap_all"), "anchor": (lambda x, n: q.anchor(x, n), "anchor"), "aligned": (lambda x, n: q.cover(x, n, q.align(x, n, q.low(x)), q.align(x, n, q.high(x))), "aligned")}


def _hist_query(key, mode, weight, w="w1", n=20):
    def fn(spark, d):
        cells, _, b = _cells(spark, d, w, n)
        return rounded(answer.grid_histograms(cells, wl.middle_box(b), b, n, mode), 4)

    add(key, fn, f"with {q.histogram(w, n, weight)} select dim, bin, round(val,4) val from hist")


def _count_query(key, mode, weight, w="w1", n=20, moved=None):
    def fn(spark, d):
        cells, _, b = _cells(spark, d, w, n)
        return rounded(answer.grid_count(cells, wl.middle_box(b), b, n, mode, moved), 4)

    add(key, fn, f"with {q.cells(w, n)} select round(sum(freq*{q.product([weight(x, n) for x in wl.LOADS[w].dims])}),4) n from cells, b")


for _k, (_weight, _mode) in _WEIGHTS.items():
    _hist_query(f"grid_hist_{_k}", _mode, _weight)
    _count_query(f"grid_count_{_k}", _mode, _weight)
_count_query("grid_count_anchor_last", "anchor_last", lambda x, n: q.anchor(x, n) + (f"*{q.cover(x, n)}" if x == "qty" else ""), moved="qty")
_hist_query("grid_hist_w2", "overlap_all", _WEIGHTS["overlap"][0], "w2", 20)

# -- exact answers, sessions, samples --------------------------------------------------------------------

_BOX1 = " and ".join(f"{x}>={q.low(x)} and {x}<={q.high(x)}" for x in wl.W1.dims)
STEPS = {"w1": 148, "w2": 228, "w3": 148, "w4": 148}


@query(f"with {q.source('w1')} select count(*) n from src, b where {_BOX1}")
def exact_count(spark, d):
    df, _, b = wl.load(spark, d, "w1")
    return answer.exact_count(df, wl.middle_box(b))


@query(f"with {q.source('w1')} select 0::bigint query, count(*) n from src, b where {_BOX1} union all select 1, count(*) from src, b where qty>={q.low('qty', 0.5)} and qty<={q.high('qty', 0.9)}")
def exact_many(spark, d):
    df, _, b = wl.load(spark, d, "w1")
    return answer.exact_many(df, [wl.middle_box(b), {"qty": wl.middle_box(b, 0.5, 0.9)["qty"]}])


def session_of(spark, d, w, b):
    return sessions.states(sessions.random_session(spark, b, STEPS[w]), b)


def _exact_session_sql(w):
    on = " and ".join(f'"{x}">=lo_{x} and "{x}"<=hi_{x}' for x in wl.LOADS[w].dims)
    return f"with {q.source(w)}, {q.session(w, STEPS[w])} select step, count(src.{wl.LOADS[w].dims[0]}) n from states left join src on {on} group by step"


@query(_exact_session_sql("w1"))
def exact_session_join(spark, d):
    df, dims, b = wl.load(spark, d, "w1")
    return answer.exact_join(df, session_of(spark, d, "w1", b), dims)


@query(_exact_session_sql("w1"))
def exact_session_aligned(spark, d):
    df, dims, b = wl.load(spark, d, "w1")
    return answer.exact_aligned(df, session_of(spark, d, "w1", b), dims)


@query(_exact_session_sql("w2"))
def exact_session_w2(spark, d):
    df, dims, b = wl.load(spark, d, "w2")
    return answer.exact_aligned(df, session_of(spark, d, "w2", b), dims)


@query(f"with {q.source('w1')}, {q.session('w1', 148)} select step, dim, side, round(\"value\",6) \"value\" from moves")
def session_moves(spark, d):
    _, _, b = wl.load(spark, d, "w1")
    return rounded(sessions.random_session(spark, b, 148))


@query(f"with {q.source('w1')}, {q.session('w1', 148)} select step, moved, {rcols(*[f'{s}_{x}' for x in wl.W1.dims for s in ('lo', 'hi')])} from states")
def session_state(spark, d):
    _, _, b = wl.load(spark, d, "w1")
    return rounded(session_of(spark, d, "w1", b))


_SAMPLE = "s as (select * from src order by ((event_id % 2147483648)*2654435761+42) % 4294967296, event_id limit (select count(*) from cells))"


@query(f"with {q.cells('w3', 20)}, {_SAMPLE} select event_id from s")
def sample_portable(spark, d):
    cells, dims, b = _cells(spark, d, "w3", 20)
    return sample.portable(wl.w3(spark, d), cells.count(), F.col("event_id"), ["event_id"]).select("event_id")


@query(f"with {q.cells('w3', 20)}, {_SAMPLE}, {q.session('w3', 148)} select step, round(count(s.event_id)*((select count(*) from src)::double/(select count(*) from cells)), 4) n from states left join s on " + " and ".join(f's."{x}">=lo_{x} and s."{x}"<=hi_{x}' for x in wl.W3.dims) + " group by step")
def sample_session(spark, d):
    df, dims, b = wl.load(spark, d, "w3")
    m = grid.build(df, dims, b, 20).count()
    s = sample.portable(df, m, F.col("event_id"), ["event_id"])
    return rounded(answer.sample_counts(s, session_of(spark, d, "w3", b), dims, df.count() / m), 4)


@query()
def sample_bernoulli(spark, d):
    return sample.bernoulli(wl.w1(spark, d), 1000, wl.w1(spark, d).count())


def _grid_session_sql(w, n, how):
    dims = wl.LOADS[w].dims
    if how == "overlap":
        f = q.product([q.cover(x, n, f"lo_{x}", f"hi_{x}") for x in dims])
    else:
        f = q.product([f"{q.anchor(x, n, f'lo_{x}', f'hi_{x}')}*(case when moved='{x}' then {q.cover(x, n, f'lo_{x}', f'hi_{x}')} else 1 end)" for x in dims])
    return f"gs as (select step, coalesce(sum(freq*{f}),0) n from states, cells, b group by step)"


def _grid_session(key, w, n, how, mode):
    def fn(spark, d):
        cells, _, b = _cells(spark, d, w, n)
        return rounded(answer.grid_counts(cells, session_of(spark, d, w, b), b, n, mode), 4)

    add(key, fn, f"with {q.cells(w, n)}, {q.session(w, STEPS[w])}, {_grid_session_sql(w, n, how)} select step, round(n,4) n from gs")


_grid_session("grid_session_overlap", "w1", 20, "overlap", "overlap_all")
_grid_session("grid_session_anchor_last", "w1", 20, "anchor_last", "anchor_last")

# -- candidates, differences, stops ------------------------------------------------------------------------


@query(f"with {q.source('w3')} select event_id, round({q.left('value', 20, q.bin_of('value', 20))},6) cand from src, b")
def left_candidate_grid(spark, d):
    df, _, b = wl.load(spark, d, "w3")
    return rounded(df.select("event_id", stops.left_edge(F.col("value"), b["value"], 20).alias("cand")))


_FIXED_STOPS = (25.0, 60.0, 61.5, 140.0, 300.0)


@query(f"with {q.source('w3')} select event_id, round(coalesce((select max(s) from (values {','.join(f'({s}::double)' for s in _FIXED_STOPS)}) t(s) where s<=src.\"value\"), value_lo),6) cand from src, b")
def left_candidate_contour(spark, d):
    df, _, b = wl.load(spark, d, "w3")
    return rounded(df.select("event_id", stops.left_contour(F.col("value"), _FIXED_STOPS, b["value"][0]).alias("cand")))


_CAND = "case dim " + " ".join(f"when '{x}' then {q.left(x, 20, q.bin_of(x, 20, chr(34) + 'value' + chr(34)))}" for x in wl.W1.dims) + " end"


@query(f"with {q.source('w1')}, {q.session('w1', 148)} select dim, side, round({_CAND},6) cand, count(*) n_queries from moves, b group by all")
def session_groups(spark, d):
    _, _, b = wl.load(spark, d, "w1")
    return rounded(stops.group_queries(sessions.random_session(spark, b, 148), b, 20))


_PREV = "prev as (select step, dim, side, coalesce(lag(\"value\") over (partition by dim, side order by step), case dim " + " ".join(f"when '{x}' then case when side=0 then {x}_lo else {x}_hi end" for x in wl.W1.dims) + " end) prev, \"value\" cur from moves, b)"
_W = "case dim " + " ".join(f"when '{x}' then {q.wide(x, 20)}" for x in wl.W1.dims) + " end"
_LO = "case dim " + " ".join(f"when '{x}' then {x}_lo" for x in wl.W1.dims) + " end"


@query(f"with {q.source('w1')}, {q.session('w1', 148)}, {_PREV}, e as (select prev.*, {_LO} lo0, {_W} w0 from prev, b) select step, dim, side, k::bigint edge, round(lo0+k*w0,6) pos, (case when cur>prev then 1 else -1 end)::bigint direction from e, range(1,20) t(k) where (cur>prev and k>(prev-lo0)/w0 and k<=(cur-lo0)/w0) or (cur<prev and k>=(cur-lo0)/w0 and k<(prev-lo0)/w0)")
def crossed_candidates(spark, d):
    _, _, b = wl.load(spark, d, "w1")
    return rounded(stops.crossed(sessions.previous(sessions.random_session(spark, b, 148), b), b, 20))


def _dense(spark, d, w="w3", n=20, box=False):
    cells, dims, b = _cells(spark, d, w, n)
    return answer.dense(answer.grid_histograms(cells, wl.middle_box(b) if box else {}, b, n), grid.edges(spark, b, n)), b, cells


def _delta_query(key, raw, scale_sql, **how):
    def fn(spark, d):
        return rounded(stops.delta(_dense(spark, d)[0], **how))

    add(key, fn, f"with {q.dense('w3', 20)}, r as (select *, {raw} from dense window w as (partition by dim order by bin)) select dim, bin, round(\"left\",6) pos, round(val,6) val, round({scale_sql},6) delta from (select *, sum(val) over (partition by dim) total, max(abs(raw)) over (partition by dim) top from r) where bin>0")


_delta_query("delta_bins", "abs(val-lag(val) over w) raw, lag(val) over w ref", "raw", mode="bins", scale="raw", sign="abs")
_delta_query("delta_bins_signed", "val-lag(val) over w raw, lag(val) over w ref", "raw/nullif(total,0)", mode="bins", scale="total", sign="signed")
_delta_query("delta_queries", "val raw, sum(val) over (w rows unbounded preceding)-val ref", "raw", mode="queries", scale="raw")
_delta_query("delta_relative", "val raw, sum(val) over (w rows unbounded preceding)-val ref", "raw/nullif(ref,0)", mode="queries", scale="before")
_delta_query("delta_max", "abs(val-lag(val) over w) raw, lag(val) over w ref", "raw/nullif(top,0)", mode="bins", scale="max")

_STOPS = f"{q.dense('w3', 20, lambda x, n: q.cover(x, n))}, st as (select dim, bin, \"left\" pos, val, abs(val-lag(val) over (partition by dim order by bin))/nullif(sum(val) over (partition by dim),0) delta from dense)"


@query(f"with {_STOPS} select dim, round(pos,6) pos, round(delta,6) delta from st where bin>0 and dim<>'hour' and delta>=0.02")
def grid_stops(spark, d):
    cells, _, b = _cells(spark, d, "w3", 20)
    return rounded(stops.grid_stops(cells, wl.middle_box(b), b, 20, "hour", 0.02))


_STOP_SHARES = (0.13, 0.37, 0.62, 0.81)


def _stop_table(spark, b):
    items = [F.struct(F.lit(x).alias("dim"), F.lit(lo + s * (hi - lo)).alias("pos")) for x, (lo, hi) in b.items() for s in _STOP_SHARES]
    return spark.range(1).select(F.explode(F.array(*items)).alias("x")).select("x.*")


_STOP_SQL = "stp as (" + " union all ".join(f"select '{x}' dim, {x}_lo+{s}::double*({x}_hi-{x}_lo) pos from b" for x in wl.W1.dims for s in _STOP_SHARES) + ")"


@query(f"with {q.source('w1')}, {q.session('w1', 148)}, {_PREV}, {_STOP_SQL} select step, dim, round(case when cur>prev then (select min(pos) from stp where stp.dim=prev.dim and pos>prev.prev and pos<=prev.cur) when cur<prev then (select max(pos) from stp where stp.dim=prev.dim and pos<prev.prev and pos>=prev.cur) end,6) hit from prev")
def first_hit(spark, d):
    _, _, b = wl.load(spark, d, "w1")
    return rounded(stops.first_hit(sessions.previous(sessions.random_session(spark, b, 148), b), _stop_table(spark, b)))


@query(f"with {q.source('w1')}, {q.session('w1', 148)}, {_STOP_SQL} select step, dim, side, round((select max(pos) from stp where stp.dim=moves.dim and pos<=moves.\"value\"),6) cand from moves")
def join_asof(spark, d):
    _, _, b = wl.load(spark, d, "w1")
    moves = sessions.random_session(spark, b, 148).withColumnRenamed("value", "v")
    return rounded(stops.as_of(moves, _stop_table(spark, b)).select("step", "dim", "side", "cand"))


@query(f"with {_STOPS} select dim, bin, round(delta,6) delta from st where bin>0 and delta>=0.01 and val>20")
def stops_rule(spark, d):
    hist = _dense(spark, d, box=True)[0]
    return rounded(stops.by_rule(stops.delta(hist, "bins", "total"), "delta >= 0.01 and val > 20").select("dim", "bin", "delta"))


@query("with l as (select event_type dim, (event_id%2)::bigint side, floor(\"value\"/25)*25 edge from events), f as (select dim, side, edge, count(*) freq from l group by all) select dim, side, edge::double edge, freq, rank from (select *, row_number() over (partition by dim, side order by freq desc, edge) rank from f) where rank<=3")
def stops_log_topk(spark, d):
    e = table(spark, d, "events")
    log = e.select(F.col("event_type").alias("dim"), (F.col("event_id") % 2).alias("side"), (F.floor(F.col("value") / 25) * 25).cast("double").alias("edge"))
    return stops.by_log(log, 3)


_EFF = q.source("w3") + ", eb as (" + " union all ".join(f"select '{x}' dim, {q.bin_of(x, 20)} bin, event_id::double m from src, b" for x in wl.W3.dims) + ")"


@query(f"with {_EFF} select dim, bin, round(avg(m),6) effect from eb group by all")
def effect_avg(spark, d):
    df, dims, b = wl.load(spark, d, "w3")
    return rounded(measures.effect(df.withColumn("m", F.col("event_id").cast("double")), dims, b, 20, "m", "avg"))


_ENT = q.source("w3") + ", eb as (" + " union all ".join(f"select '{x}' dim, {q.bin_of(x, 20)} bin, event_type m from src, b" for x in wl.W3.dims) + "), ec as (select dim, bin, m, count(*) c from eb group by all)"


@query(f"with {_ENT} select dim, bin, round(log2(sum(c))-sum(c*log2(c))/sum(c),6) effect from ec group by dim, bin")
def effect_entropy(spark, d):
    df, dims, b = wl.load(spark, d, "w3")
    return rounded(measures.effect(df, dims, b, 20, "event_type", "entropy"))


@query(f"with {_EFF}, ef as (select dim, bin, sum(m) effect from eb group by all) select dim, bin, effect, rank from (select *, row_number() over (partition by dim order by effect desc, bin) rank from ef) where rank<=2")
def stops_max_effect(spark, d):
    df, dims, b = wl.load(spark, d, "w3")
    return stops.by_effect(measures.effect(df.withColumn("m", F.col("event_id").cast("double")), dims, b, 20, "m", "sum"), "effect", 2)


@query(f"with {_EFF}, ef as (select dim, bin, sum(m) effect from eb group by all), ch as (select *, abs(effect-lag(effect) over (partition by dim order by bin)) change from ef) select dim, bin, effect, change, rank from (select *, row_number() over (partition by dim order by change desc, bin) rank from ch where change is not null) where rank<=2")
def stops_max_change(spark, d):
    df, dims, b = wl.load(spark, d, "w3")
    return stops.by_change(measures.effect(df.withColumn("m", F.col("event_id").cast("double")), dims, b, 20, "m", "sum"), "effect", 2)


@query(f"with {q.dense('w3', 20)}, st as (select dim, \"left\" pos from dense where bin in (0,3,7,12)), p as (select a.dim, a.pos lo, c.pos hi from st a join st c on a.dim=c.dim and a.pos<c.pos), wh as (select dim, sum(val) al, max(\"right\")-min(\"left\") width from dense group by dim), i as (select p.dim, lo, hi, sum(val) rows from p join dense d on d.dim=p.dim and d.\"left\">=lo-1e-9 and d.\"right\"<=hi+1e-9 group by all), sc as (select i.dim, lo, hi, rows, rows/(hi-lo) density, (rows/al)*((rows/(hi-lo))/(al/width)) score from i join wh on i.dim=wh.dim where al>0) select dim, round(lo,6) lo, round(hi,6) hi, round(rows,6) rows, round(density,6) density, round(score,6) score, rank from (select *, row_number() over (partition by dim order by round(score,9) desc, lo, hi) rank from sc) where rank<=3")
def suggest_range(spark, d):
    hist, _, _ = _dense(spark, d)
    return rounded(stops.suggest_range(hist, hist.where("bin in (0,3,7,12)").select("dim", F.col("left").alias("pos"))))


@query(f"with {q.dense('w3', 20)} select dim, bin, val<=0 \"empty\", last_value(case when val>0 then bin end ignore nulls) over (partition by dim order by bin rows between unbounded preceding and current row) near_left, first_value(case when val>0 then bin end ignore nulls) over (partition by dim order by bin rows between current row and unbounded following) near_right from dense")
def empty_guard(spark, d):
    return stops.empty_guard(_dense(spark, d)[0])


@query(f"with {q.dense('w3', 20)}, st as (select dim, \"left\" pos, abs(val-lag(val) over (partition by dim order by bin))/nullif(sum(val) over (partition by dim),0) delta, bin from dense), ps as (select dim, list({{'p': pos, 'd': delta}} order by round(delta,12) desc, pos) l from st where bin>0 group by dim), k as (select dim, unnest(list_reduce(list_transform(l, lambda x: [x]), lambda a, x: case when len(a)<4 and len(list_filter(a, lambda y: abs(y.p-x[1].p)<2.0::double))=0 then list_concat(a, x) else a end)) c from ps) select dim, round(c.p,6) pos, round(c.d,6) delta from k")
def thin_stops(spark, d):
    hist, _, _ = _dense(spark, d)
    return rounded(stops.thin(stops.delta(hist, "bins", "total").withColumn("delta", F.round("delta", 12)), 4, 2.0))


# -- stickiness and pixels -------------------------------------------------------------------------------

_STICK = "((least(delta,0.2::double)-0.02::double)/(0.2::double-0.02::double)+0.02::double)"


@query(f"with {_STOPS} select dim, bin, round(delta,6) delta, round(case when delta>=0.02 then {_STICK} end,6) stickiness from st where bin>0")
def stick_ratio(spark, d):
    s = stops.delta(_dense(spark, d, box=True)[0], "bins", "total")
    return rounded(s.select("dim", "bin", "delta", stick.ratio(F.col("delta"), 0.02, 0.2).alias("stickiness")))


@query(f"with {_STOPS} select dim, round(pos,6) pos, round(case when delta>=0.02 then {_STICK} end*60,6) hold from st where bin>0 and delta>=0.02")
def stick_distance(spark, d):
    s = stops.delta(_dense(spark, d, box=True)[0], "bins", "total").where("delta >= 0.02")
    return rounded(stick.annotate(s, 0.02, 0.2, 60.0).select("dim", "pos", "hold"))


@query("with v as (select event_id, abs(\"value\"-lag(\"value\") over (partition by user_id order by ts, event_id)) speed from events) select event_id, round(54*(1+0.5::double*speed/(speed+100)),6) hold from v where speed is not null")
def stick_speed(spark, d):
    from pyspark.sql import Window

    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = table(spark, d, "events").select("event_id", F.abs(F.col("value") - F.lag("value").over(w)).alias("speed")).where("speed is not null")
    return rounded(e.select("event_id", stick.with_speed(F.lit(54.0), F.col("speed")).alias("hold")))


@query("with v as (select event_id, abs(\"value\"-lag(\"value\") over (partition by user_id order by ts, event_id)) speed from events) select event_id, round(0.6::double/(1+0.5::double*speed/(speed+100)),6) scale from v where speed is not null")
def scale_speed(spark, d):
    """The faster the slide, the lower the scale."""
    from pyspark.sql import Window

    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = table(spark, d, "events").select("event_id", F.abs(F.col("value") - F.lag("value").over(w)).alias("speed")).where("speed is not null")
    return rounded(e.select("event_id", stick.scale_with_speed(F.lit(0.6), F.col("speed")).alias("scale")))


@query(f"with {q.source('w3')}, p as (select event_id, (\"value\"-value_lo)/(value_hi-value_lo)*300 px, value_lo, value_hi from src, b), e as (select *, round(px/6.0::double)*6 ed from p) select event_id, round(px,6) px, round(value_lo+(case when abs(px-ed)<=(1-0.8::double)*6/2 then ed else px end)/300*(value_hi-value_lo),6) v from e")
def pixel_map(spark, d):
    df, _, b = wl.load(spark, d, "w3")
    p = pointer.Profile()
    px = df.select("event_id", pointer.to_pixel(F.col("value"), *b["value"], p).alias("px"))
    return rounded(px.select("event_id", "px", pointer.to_value(F.col("px"), *b["value"], 50, p).alias("v")))


def traces(spark, d):
    e = table(spark, d, "events")
    t = F.unix_micros(F.col("ts").cast("timestamp")) / 1e6
    return e.select(F.col("user_id").alias("trace_id"), t.alias("t"), (F.col("value") * 300 / 490.02).alias("x"), F.col("value").alias("v"), F.get_json_object("props", "$.k").cast("double").alias("z"), F.pmod(F.floor(F.col("value") * 7), F.lit(90)).cast("double").alias("angle"), "event_id")


TRACES_SQL = "tr as (select user_id trace_id, epoch_us(ts)/1e6 t, \"value\"*300/490.02::double x, \"value\" v, regexp_extract(props, '\"k\": ([0-9]+)', 1)::double z, (floor(\"value\"*7)::bigint%90)::double angle, event_id from events)"


@query(f"with {TRACES_SQL} select trace_id, round(t,3) t, round(x,6) x, round(greatest(least(x,300),0),6) handle from tr")
def pointer_plain(spark, d):
    out = pointer.plain(traces(spark, d), pointer.Profile())
    return out.select("trace_id", F.round("t", 3).alias("t"), F.round("x", 6).alias("x"), F.round("handle", 6).alias("handle"))


@query()
def pointer_follow(spark, d):
    return pointer.follow(traces(spark, d), [(60.0, 20.0), (150.0, 54.0), (240.0, 10.0)], pointer.Profile())


@query()
def pointer_edges(spark, d):
    """The same traces with a handle of two edges, taken hold of 20 pixels from its left one."""
    return pointer.follow(traces(spark, d), [(60.0, 20.0), (150.0, 54.0), (240.0, 10.0)], pointer.Profile(grip=20.0))


@query()
def motion_follow(spark, d):
    return motion.follow(traces(spark, d), [(60.0, 20.0), (150.0, 54.0), (240.0, 10.0)], pointer.Profile("motion"))


@query(f"with {TRACES_SQL} select trace_id, event_id, round(sum(0.2::double*coalesce(d,0)) over (partition by trace_id order by t rows unbounded preceding),6) handle from (select *, x-lag(x) over (partition by trace_id order by t) d from tr)")
def motion_plain(spark, d):
    tr = traces(spark, d)
    out = motion.plain(tr, pointer.Profile("motion"))
    return rounded(out.join(tr.select("trace_id", "t", "event_id"), ["trace_id", "t"]).select("trace_id", "event_id", "handle"))


@query(f"with {TRACES_SQL} select event_id, round(avg(x) over (partition by trace_id order by t rows between 9 preceding and current row),6) s_x, round(avg(angle) over (partition by trace_id order by t rows between 9 preceding and current row),6) s_angle from tr")
def smooth10(spark, d):
    return rounded(motion.smooth(traces(spark, d), ["x", "angle"]).select("event_id", "s_x", "s_angle"))


@query(f"with {TRACES_SQL} select event_id, round(greatest(0,least(1,(x-20)/250)),6) u, round(greatest(0,least(1,(z-10)/80)),6) v, x between 20 and 270 and z between 10 and 90 active from tr")
def project_2d(spark, d):
    return rounded(motion.project(traces(spark, d).drop("v"), ("x", "z"), ((20.0, 270.0), (10.0, 90.0))).select("event_id", "u", "v", "active"))


@query(f"with {TRACES_SQL} select event_id, least(floor(z/100*4),3)::bigint slider, least(floor(x/300*2),1)::bigint handle from tr")
def pick_handle(spark, d):
    s, h = motion.pick_handle(F.col("x") / 300, F.col("z") / 100, 4)
    return traces(spark, d).select("event_id", s.alias("slider"), h.alias("handle"))


_GEST = TRACES_SQL + """, a as (select *, case when angle<30 then 'closed' else 'open' end side, lag(angle) over w p from tr window w as (partition by trace_id order by t)),
a2 as (select *, lag(side) over (partition by trace_id order by t) ps from a),
a3 as (select *, sum(case when ps is null or ps<>side then 1 else 0 end) over w f, sum(case when p is not null and ((side='closed' and angle<p) or (side='open' and angle>p)) then 0 else 1 end) over w br from a2 window w as (partition by trace_id order by t rows unbounded preceding)),
a4 as (select *, least(count(*) over (partition by trace_id, f order by t rows unbounded preceding),10) side_run, least(count(*) over (partition by trace_id, br order by t rows unbounded preceding)-1,10) mono_run from a3),
a5 as (select *, case when side_run>=3 then side||'_held' when mono_run>=2 then case side when 'closed' then 'closed_falling' else 'open_rising' end else side||'_other' end state from a4)"""


@query(f"with {_GEST} select event_id, side, side_run, mono_run, state from a5")
def gesture_states(spark, d):
    return motion.gesture(traces(spark, d), 30.0, 3).select("event_id", "side", F.col("side_run").cast("long").alias("side_run"), F.col("mono_run").cast("long").alias("mono_run"), "state")


@query(f"with {_GEST}, a6 as (select *, case state when 'closed_held' then 'slide' when 'open_held' then 'switch' end action from a5) select event_id, action, coalesce(action is not null and action is distinct from lag(action) over (partition by trace_id order by t), false) begins from a6")
def gesture_actions(spark, d):
    return motion.actions(motion.gesture(traces(spark, d), 30.0, 3)).select("event_id", "action", "begins")


@query(f"with {_GEST} select event_id, coalesce(state='closed_held', false) selected, round(greatest(0,least(1,(x-20)/250))*600,6) cursor_px from a5")
def visual_state(spark, d):
    """What a chart shows of a hand: is the handle selected, and where its virtual cursor is on a slider of 600 pixels."""
    tr = motion.actions(motion.gesture(traces(spark, d), 30.0, 3))
    seen = motion.project(tr.drop("v"), ("x", "z"), ((20.0, 270.0), (10.0, 90.0)))
    return rounded(feedback.visual_state(seen, 600.0).select("event_id", "selected", "cursor_px"))


@query(f"with {TRACES_SQL} select event_id, round(0.1::double+0.5::double*(1/(1+exp(-0.5::double*(x-a-8))))*(1/(1+exp(-0.5::double*(b-8-x)))),6) s from (select event_id, x, case when x>=150 then 150 when x>=60 then 60 else null end a, case when x<60 then 60 when x<150 then 150 else null end b from tr) where a is not null and b is not null")
def dynamic_scale(spark, d):
    t = traces(spark, d).where("x >= 60 and x < 150")
    return rounded(t.select("event_id", motion.scale(F.col("x"), [60.0, 150.0], pointer.Profile("motion")).alias("s")))


# -- the query form and feedback ---------------------------------------------------------------------------


@query(f"with {q.dense('w3', 20, lambda x, n: q.cover(x, n, '10', '120') if x == 'value' else '1')}, st as (select dim, bin, \"left\" pos, val, abs(val-lag(val) over (partition by dim order by bin))/nullif(sum(val) over (partition by dim),0) delta from dense) select dim, bin, round(pos,6) pos, round(delta,6) delta, round(case when delta>=0.02 then {_STICK} end*60,6) stick from st where bin>0 and delta>=0.02")
def guided_sql(spark, d):
    wl.w3(spark, d).createOrReplaceTempView("guided_events")
    text = "SELECT count(*) FROM guided_events WHERE 10 <= value <= 120 GUIDE BY delta >= 0.02 RESPOND WITH stick(0.02, 0.2, 60)"
    return rounded(dialect.run(spark, text, wl.W3.dims).select("dim", "bin", "pos", "delta", "stick"))


_JOINED = "src as (select l_extendedprice::double price, l_quantity::double qty from lineitem, orders where l_orderkey=o_orderkey and o_orderpriority='1-URGENT'), b as (select min(price) price_lo, max(price) price_hi, min(qty) qty_lo, max(qty) qty_hi from src)"


@query(f"with {_JOINED}, g as (select {q.bin_of('qty', 20)} bin, {q.bin_of('price', 20)} bp, price from src, b), w as (select bp, {q.cover('price', 20, '20000', '60000', 'bp')} w from (select distinct bp from g), b), h as (select bin, sum(price*w) s, sum(w) n from g join w using (bp) group by bin), sp as (select i::bigint bin, qty_lo+i*{q.wide('qty', 20)} pos from b, range(20) t(i)), dn as (select bin, pos, coalesce(s/nullif(n,0),0) val from sp left join h using (bin)), dl as (select *, abs(val-lag(val) over (order by bin))/nullif(sum(val) over (),0) delta from dn) select 'qty' dim, bin, round(pos,6) pos, round(delta,6) delta from dl where bin>0")
def guided_join(spark, d):
    """Two relations and another aggregate: stops of a mean over a join; the dimension that moved has none."""
    for name in ("lineitem", "orders"):
        table(spark, d, name).createOrReplaceTempView(f"guided_{name}")
    text = "SELECT avg(l_extendedprice) FROM guided_lineitem, guided_orders WHERE l_orderkey = o_orderkey AND o_orderpriority = '1-URGENT' AND l_extendedprice BETWEEN 20000 AND 60000 GUIDE BY delta >= 0"
    return rounded(dialect.run(spark, text, ("l_extendedprice", "l_quantity"), moved="l_extendedprice").select(F.lit("qty").alias("dim"), "bin", "pos", "delta"))


@query()
def guided_contour(spark, d):
    """The same form answered from a contour summary: its stops do not move with filters."""
    wl.w4(spark, d).createOrReplaceTempView("guided_boxes")
    text = "SELECT count(*) FROM guided_boxes WHERE 0 <= x <= 120 GUIDE BY delta >= 0.1 RESPOND WITH stick(0.1, 1, 60)"
    return rounded(dialect.run(spark, text, wl.W4.dims, method="contour", k=6).select("dim", "pos", "delta", "stick"))


@query("select 20::bigint bins, count(*)::double \"rows\" from events")
def histogram_builtin(spark, d):
    """Spark's own histogram sketch beside the grid's: its bars add up to the rows."""
    h = table(spark, d, "events").agg(F.histogram_numeric("value", F.lit(20)).alias("h"))
    return h.select(F.size("h").cast("long").alias("bins"), F.aggregate("h", F.lit(0.0), lambda a, x: a + x["y"]).alias("rows"))


@query("select count(*) n from events where \"value\" between 10 and 120 and event_type is not null")
def guided_count(spark, d):
    wl.w3(spark, d).createOrReplaceTempView("guided_events")
    text = "SELECT count(*) AS n FROM guided_events WHERE value BETWEEN 10 AND 120 AND event_type is not null GUIDE BY delta >= 0.02"
    return dialect.count(spark, text)


@query(f"with {q.dense('w3', 20)} select dim, bin, round(bin*15.0,6)::double x, round(val/max(val) over (partition by dim),6) height, bin in (3,7) \"stop\" from dense")
def feedback_bar(spark, d):
    hist = _dense(spark, d)[0]
    return rounded(feedback.bar_payload(hist, hist.where("bin in (3,7)").select("dim", "bin"), 300.0, 20))


@query(f"with {q.dense('w3', 20)} select dim, bin, round((sum(val) over (partition by dim order by bin rows unbounded preceding)-val)/sum(val) over (partition by dim)*360,6) \"start\", round(sum(val) over (partition by dim order by bin rows unbounded preceding)/sum(val) over (partition by dim)*360,6) \"end\" from dense")
def feedback_pie(spark, d):
    return rounded(feedback.pie_payload(_dense(spark, d)[0]))


# -- measures --------------------------------------------------------------------------------------------


@query("select * from (" + " union all ".join(f"(with {q.cells(w, n)} select 'grid_{w}_{n}' summary, count(*) rows_left from cells)" for w in ("w1", "w2", "w3") for n in (20, 50)) + ")")
def rows_left(spark, d):
    return quality.rows_left({f"grid_{w}_{n}": _cells(spark, d, w, n)[0] for w in ("w1", "w2", "w3") for n in (20, 50)})


_EX = lambda w: "ex as (select step, count(src." + wl.LOADS[w].dims[0] + ")::double h from states left join src on " + " and ".join(f'"{x}">=lo_{x} and "{x}"<=hi_{x}' for x in wl.LOADS[w].dims) + " group by step)"


def _distance(key, w, n, how, mode):
    def fn(spark, d):
        df, dims, b = wl.load(spark, d, w)
        s = session_of(spark, d, w, b)
        exact = answer.exact_aligned(df, s, dims)
        return rounded(quality.distance_over_session(exact, answer.grid_counts(grid.build(df, dims, b, n), s, b, n, mode)))

    add(key, fn, f"with {q.cells(w, n)}, {q.session(w, STEPS[w])}, {_EX(w)}, {_grid_session_sql(w, n, how)} select round(sum(abs(h/(select sum(h) from ex)-n/(select sum(n) from gs))),6) distance from ex join gs using (step)")


_distance("l1_session", "w1", 20, "overlap", "overlap_all")
_distance("l1_session_anchor_last", "w1", 20, "anchor_last", "anchor_last")
_distance("l1_session_w3", "w3", 20, "anchor_last", "anchor_last")


@query(f"with {q.cells('w1', 20)}, {q.session('w1', 148)}, {_EX('w1')}, {_grid_session_sql('w1', 20, 'anchor_last')}, e as (select greatest(h,1) h1, greatest(n,1) n1, h, n from ex join gs using (step)) select round(avg(abs(h-n)/h1),6) mean_relative, round(max(abs(h-n)),4) largest, round(avg(greatest(h1/n1,n1/h1)),6) q_error from e")
def q_errors(spark, d):
    df, dims, b = wl.load(spark, d, "w1")
    s = session_of(spark, d, "w1", b)
    e = quality.errors(answer.exact_aligned(df, s, dims), answer.grid_counts(grid.build(df, dims, b, 20), s, b, 20, "anchor_last"))
    return e.select(F.round("mean_relative", 6).alias("mean_relative"), F.round("largest", 4).alias("largest"), F.round("q_error", 6).alias("q_error"))


@query(f"with {q.histogram('w1', 20, lambda x, n: q.anchor(x, n))}, h2 as (select 'price' dim, {q.bin_of('price', 20)} bin, count(*) val from src, b where qty between {q.low('qty')} and {q.high('qty')} and ship_day between {q.low('ship_day')} and {q.high('ship_day')} group by all) select dim, round(sum(abs(h-k)),6) distance from (select 'price' dim, coalesce(e.val,0)/(select sum(val) from h2) h, coalesce(g.val,0)/(select sum(val) from hist where dim='price') k from h2 e full join (select * from hist where dim='price') g using (bin)) group by dim")
def l1_bins(spark, d):
    df, dims, b = wl.load(spark, d, "w1")
    box = wl.middle_box(b)
    rows = df.where(answer.inside({k: v for k, v in box.items() if k != "price"}))
    exact = rows.groupBy(grid.bin_expr(F.col("price"), *b["price"], 20).alias("bin")).agg(F.count(F.lit(1)).alias("val")).select(F.lit("price").alias("dim"), "bin", "val")
    near = answer.grid_histograms(grid.build(df, dims, b, 20), box, b, 20, "anchor").where("dim = 'price'")
    return rounded(quality.distance_over_bins(exact, near))
