"""Queries on the contour summary, other detectors, and the choice of the number of clusters."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import answer, contour, contour_alt, grid, kchoice, quality, sessions, stops
from ..operators.domain import bounds, normalise
from ..sources.tables import table
from . import sqltext as q
from . import workloads as wl
from .q_summary import STEPS, rounded
from .registry import add, query

DIMS = wl.W4.dims
Z = [f"z_{x}" for x in DIMS]
SEEDS = wl.PLANTED_SEEDS
K = len(SEEDS)


def _assigned(spark, d):
    df, dims, b = wl.load(spark, d, "w4")
    return contour.assign(normalise(df, dims, "minmax", b), Z, SEEDS), b


def _hists(spark, d, n=20):
    """The summary, made in one scan and kept; what is asked of it does not read the rows again."""
    a, b = _assigned(spark, d)
    return contour.kept(contour.histograms(a, DIMS, b, n)), b


@query(f"with {q.clustered()} select cluster, box, count(*) n, round(sum(dist2),4) cost from c group by all")
def assign_nearest(spark, d):
    a, _ = _assigned(spark, d)
    return rounded(a.groupBy("cluster", "box").agg(F.count(F.lit(1)).alias("n"), F.sum("dist2").alias("cost")), 4)


def _rounds_sql(rounds: int) -> str:
    text = q.clustered()
    name = "c"
    for r in range(rounds):
        row, centres = q.centre_row(f"r{r}", name, DIMS, K)
        text += f", {row}"
        if r < rounds - 1:
            text += f", {q.assigned(f'c{r}', 'u', DIMS, centres, f', r{r}')}"
            name = f"c{r}"
    last = f"r{rounds - 1}"
    parts = [f"select {i}::bigint cluster, " + ", ".join(f"round(m{i}_{x},6) m_{x}" for x in DIMS) + f" from {last}" for i in range(K)]
    return f"with {text} " + " union all ".join(parts)


@query(_rounds_sql(3))
def lloyd_rounds3(spark, d):
    df, dims, b = wl.load(spark, d, "w4")
    got, _ = contour.lloyd(normalise(df, dims, "minmax", b), Z, SEEDS, 3, tol=-1.0)
    rows = [(i, *map(float, c)) for i, c in enumerate(got)]
    return rounded(spark.createDataFrame(rows, "cluster long, " + ", ".join(f"m_{x} double" for x in DIMS)))


_MID = {
    "distance": "mid as (select cluster, quantile_cont(sqrt(dist2),0.5) mid from c group by cluster)",
    "point": "pt as (select cluster, " + ", ".join(f"quantile_cont(z_{x},0.5) p_{x}" for x in DIMS) + " from c group by cluster), mid as (select cluster, sqrt(" + "+".join("power(p_{x}-(case cluster {w} end),2)".format(x=x, w=" ".join(f"when {i} then {s[j]!r}::double" for i, s in enumerate(SEEDS))) for j, x in enumerate(DIMS)) + ") mid from pt)",
}


def _outliers(kind):
    def fn(spark, d):
        a, _ = _assigned(spark, d)
        r = contour.ratios(a, Z, SEEDS, kind, exact=True)
        return rounded(r.groupBy("cluster").agg(F.max("mid").alias("mid"), F.count_if(F.col("ratio") > 1.3).alias("dropped"), F.count(F.lit(1)).alias("n")))

    add(f"outlier_ratio_{kind}", fn, f"with {q.clustered()}, {_MID[kind]} select cluster, round(mid,6) mid, count(*) filter (sqrt(dist2)/mid>1.3) dropped, count(*) n from c join mid using (cluster) group by cluster, mid")


for _kind in _MID:
    _outliers(_kind)

_row, _centres = q.centre_row("r0", "kept", DIMS, K)
_KEPT = f"{_MID['distance']}, kept as (select c.* from c join mid using (cluster) where not (mid>0 and sqrt(dist2)/mid>1.3))"


@query(f"with {q.clustered()}, {_KEPT}, {_row}, k2 as (select * exclude (cluster, dist2) from kept), {q.assigned('again', 'k2', DIMS, _centres, ', r0')} select cluster, count(*) n, round(avg(sqrt(dist2)),6) spread from again group by cluster")
def recluster(spark, d):
    a, _ = _assigned(spark, d)
    kept = contour.trim(a, Z, SEEDS, 1.3, exact=True)
    m = contour.means(kept, Z).orderBy("cluster").collect()
    again = contour.assign(kept.drop("cluster", "dist2"), Z, [[r[f"m_{z}"] for z in Z] for r in m])
    return rounded(again.groupBy("cluster").agg(F.count(F.lit(1)).alias("n"), F.avg(F.sqrt("dist2")).alias("spread")))


@query(f"with {q.cluster_hists(20)} select cluster, dim, bin, val from hists")
def cluster_hist_global(spark, d):
    return _hists(spark, d)[0]


_LOCAL = ", ".join(f"min({x}) l_{x}, max({x}) h_{x}" for x in DIMS)


@query(f"with {q.clustered()}, e as (select cluster, {_LOCAL} from c group by cluster), l as (" + " union all ".join(f"select c.cluster, '{x}' dim, (case when h_{x}>l_{x} then least(floor(({x}-l_{x})/(h_{x}-l_{x})*10),9) else 0 end)::bigint bin from c join e on c.cluster=e.cluster" for x in DIMS) + ") select cluster, dim, bin, count(*) val from l group by all")
def cluster_hist_local(spark, d):
    a, _ = _assigned(spark, d)
    return contour.local_histograms(a, DIMS, 10).select("cluster", "dim", "bin", "val")


def _drawn_sql() -> str:
    parts = []
    for x in DIMS:
        left = f"l_{x}+bin*(h_{x}-l_{x})/10"
        w = q.wide(x, 20)
        share = f"case when h_{x}>l_{x} then greatest(0::double, least({left}+(h_{x}-l_{x})/10, {x}_lo+g*{w}+{w})-greatest({left}, {x}_lo+g*{w}))/((h_{x}-l_{x})/10) else (case when g=least(floor((l_{x}-{x}_lo)/{w}),19) then 1 else 0 end) end"
        parts.append(f"select '{x}' dim, g::bigint bin, sum(val*{share}) val from (select cluster, (case when h_{x}>l_{x} then least(floor(({x}-l_{x})/(h_{x}-l_{x})*10),9) else 0 end)::bigint bin, count(*) val, any_value(l_{x}) l_{x}, any_value(h_{x}) h_{x} from c join e using (cluster) group by all), b, range(20) t(g) group by g")
    return f"with {q.clustered()}, e as (select cluster, {_LOCAL} from c group by cluster), sp as ({' union all '.join(parts)}) select dim, bin, round(val,6) val from sp where val>0"


@query(_drawn_sql())
def cluster_hist_local_drawn(spark, d):
    a, b = _assigned(spark, d)
    return rounded(contour.local_to_global(contour.local_histograms(a, DIMS, 10), b, 10, 20))


def _cover(how):
    def fn(spark, d):
        h, b = _hists(spark, d)
        return rounded(answer.cover_ratio(h, wl.middle_box(b), b, 20, how))

    add(f"cover_{how}", fn, f"with {q.cluster_hists(20)}, {q.ratios(20, how)} select cluster, dim, round(ratio,6) ratio from ratios")


for _how in ("mass", "extent"):
    _cover(_how)

_OTHER = "h2 as (select h.cluster, h.dim, h.bin, h.val, coalesce((select product(r.ratio) from ratios r where r.cluster=h.cluster and r.dim<>h.dim),1) f from hists h)"


@query(f"with {q.cluster_hists(20)}, {q.ratios(20)}, {_OTHER} select dim, bin, round(sum(val*f),4) val from h2 group by all")
def contour_hist(spark, d):
    h, b = _hists(spark, d)
    return rounded(answer.contour_histograms(h, wl.middle_box(b), b, 20), 4)


@query(f"with {q.cluster_hists(20)}, {q.ratios(20)}, s as (select cluster, sum(val) n from hists where dim='x' group by cluster), p as (select cluster, product(ratio) p from ratios group by cluster) select round(sum(n*p),4) n from s join p using (cluster)")
def contour_count(spark, d):
    h, b = _hists(spark, d)
    return rounded(answer.contour_count(h, wl.middle_box(b), b, 20), 4)


_EDGES = "pk as (select cluster, dim, max(val) top from hists group by all), en as (select h.cluster, h.dim, min(bin) f, max(bin) l from hists h join pk on h.cluster=pk.cluster and h.dim=pk.dim where val>0.05*top group by all)"


def _edge_rows(edge: str) -> str:
    more = "+1" if edge == "outer" else ""
    parts = []
    for x in DIMS:
        parts.append(f"select dim, cluster, 'left' side, {x}_lo+f*{q.wide(x, 20)} pos from en, b where dim='{x}'")
        parts.append(f"select dim, cluster, 'right' side, {x}_lo+(l{more})*{q.wide(x, 20)} pos from en, b where dim='{x}'")
    return " union all ".join(parts)


def _edges(edge):
    def fn(spark, d):
        h, b = _hists(spark, d)
        return rounded(contour.edges(h, b, 20, 0.05, edge))

    add(f"contour_edges_{edge}", fn, f"with {q.cluster_hists(20)}, {_EDGES}, ed as ({_edge_rows(edge)}) select dim, cluster, side, round(pos,6) pos from ed")


for _edge in ("key", "outer"):
    _edges(_edge)

_DENSE = f"od as ({_edge_rows('outer')}), sp as (select dim, cluster, max(pos)-min(pos) w from od group by all), dn as (select h.dim, h.cluster, sum(val)/any_value(w) raw from hists h join sp on h.dim=sp.dim and h.cluster=sp.cluster group by all), den as (select dim, cluster, raw/max(raw) over (partition by dim) density from dn)"


@query(f"with {q.cluster_hists(20)}, {_EDGES}, {_DENSE} select dim, cluster, round(density,6) density from den")
def contour_density(spark, d):
    h, b = _hists(spark, d)
    return rounded(contour.density(h, contour.edges(h, b, 20, 0.05, "outer")))


@query(f"with {q.cluster_hists(20)}, {_EDGES}, {_DENSE}, ky as ({_edge_rows('key')}) select dim, round(pos,6) pos, round(max(density),6) density from ky join den using (dim, cluster) group by dim, round(pos,6)")
def contour_stops(spark, d):
    h, b = _hists(spark, d)
    keys = contour.edges(h, b, 20, 0.05, "key").withColumn("pos", F.round("pos", 6))
    return rounded(stops.contour_stops(keys, contour.density(h, contour.edges(h, b, 20, 0.05, "outer"))))


@query(f"with {q.cluster_hists(20)}, {_EDGES}, {_DENSE}, ky as ({_edge_rows('key')}), {q.ratios(20)}, lv as (select ky.dim, round(pos,6) pos, density*coalesce((select product(r.ratio) from ratios r where r.cluster=ky.cluster and r.dim<>ky.dim),1) d from ky join den using (dim, cluster)) select dim, pos, round(max(d),6) density from lv group by dim, pos")
def contour_stops_live(spark, d):
    h, b = _hists(spark, d)
    return rounded(stops.live_contour_stops(contour.edges(h, b, 20).withColumn("pos", F.round("pos", 6)), contour.density(h, contour.edges(h, b, 20, 0.05, "outer")), answer.cover_ratio(h, wl.middle_box(b), b, 20)))


def _session(spark, b):
    return sessions.states(sessions.random_session(spark, b, STEPS["w4"]), b)


_CPART = "case dim " + " ".join(f"when '{x}' then {q.cover(x, 20, f'lo_{x}', f'hi_{x}', 'bin')}" for x in DIMS) + " end"


_SESSION_SQL = f"with {q.cluster_hists(20)}, {q.session('w4', 148)}, rt as (select step, cluster, dim, sum(val*({_CPART}))/sum(val) ratio from states, hists, b group by all), p as (select step, cluster, product(ratio) p from rt group by all), s as (select cluster, sum(val) n from hists where dim='x' group by cluster) select step, round(sum(n*p),4) n from p join s using (cluster) group by step"


@query(_SESSION_SQL)
def contour_session(spark, d):
    h, b = _hists(spark, d)
    return rounded(answer.contour_counts(h, _session(spark, b), b, 20), 4)


def _fit_sql(rounds: int, tau: float) -> str:
    """Two fits of so many rounds from the given seeds, outliers dropped between them by exact middles."""
    row, centres = q.centre_row("r0", "c", DIMS, K)
    text, last = f"{q.clustered()}, {row}", "r0"
    for r in range(1, rounds):
        text += f", {q.assigned(f'c{r}', 'u', DIMS, centres, f', {last}')}"
        row, centres = q.centre_row(f"r{r}", f"c{r}", DIMS, K)
        text, last = f"{text}, {row}", f"r{r}"
    text += f", {q.assigned('a1', 'u', DIMS, centres, f', {last}')}, mids as (select cluster, quantile_cont(sqrt(dist2),0.5) mid from a1 group by cluster), t as (select a1.* exclude (cluster, dist2) from a1 join mids using (cluster) where not (mid>0 and sqrt(dist2)/mid>{tau!r}::double))"
    centres, also = q.literal_centres(DIMS, SEEDS), ""
    for r in range(rounds):
        text += f", {q.assigned(f'd{r}', 't', DIMS, centres, also)}"
        row, centres = q.centre_row(f"s{r}", f"d{r}", DIMS, K)
        text, also = f"{text}, {row}", f", s{r}"
    text += f", {q.assigned('f', 't', DIMS, centres, also)}"
    parts = [f"select cluster, '{x}' dim, {q.bin_of(x, 20)} bin, count(*) val from f, b group by all" for x in DIMS]
    return f"with {text} " + " union all ".join(parts)


@query(_fit_sql(2, 1.3))
def contour_fit_rounds2(spark, d):
    """The whole backend with two rounds of moves each time, from given seeds: what another engine repeats step by step."""
    df, dims, b = wl.load(spark, d, "w4")
    return contour.fit(df, dims, b, 20, K, SEEDS, tau=1.3, rounds=2, exact=True).hists


@query()
def contour_fit_w4(spark, d):
    """The whole backend: normalise, seed by farthest points, cluster, drop outliers, cluster again, histograms."""
    df, dims, b = wl.load(spark, d, "w4")
    return contour.fit(df, dims, b, 20, K).hists


@query()
def contour_seeds(spark, d):
    """(how, cost0, cost): within-cluster cost before the first move and after the last, for each way to choose seeds."""
    df, dims, b = wl.load(spark, d, "w4")
    scaled = normalise(df, dims, "minmax", b).select(*Z).persist()
    points = contour.bounded_sample(scaled, Z)
    ways = {"diagonal": contour.seed_diagonal(K, len(Z)), "random": contour.seed_random(points, K), "farthest": contour.seed_farthest(points, K), "parallel": contour.lloyd_builtin(scaled, Z, K, rounds=1)}
    rows = []
    for how, seeds in ways.items():
        _, costs = contour.lloyd(scaled, Z, seeds)
        rows.append((how, costs[0], costs[-1]))
    scaled.unpersist()
    return rounded(spark.createDataFrame(rows, "how string, cost0 double, cost double"))


@query(_SESSION_SQL)
def contour_step(spark, d):
    """The incremental form after every move of a session: (step, n)."""
    h, b = _hists(spark, d)
    state = answer.ContourState([tuple(r) for r in h.select("cluster", "dim", "bin", "val").collect()], b, 20)
    out = []
    for r in _session(spark, b).orderBy("step").collect():
        state.move(r["moved"], r[f"lo_{r['moved']}"], r[f"hi_{r['moved']}"])
        out.append((r["step"], state.count()))
    return rounded(spark.createDataFrame(out, "step long, n double"), 4)


def _gaps(df, dims, b):
    """k from 1 to 50, ten reference sets, 1 % of the rows (1,000 at least)."""
    return kchoice.gap(normalise(df, dims, "minmax", b), [f"z_{x}" for x in dims], k_max=50, share=0.01)


@query()
def gap_statistic(spark, d):
    df, dims, b = wl.load(spark, d, "w4")
    return rounded(_gaps(df, dims, b))


@query()
def gap_pick(spark, d):
    df, dims, b = wl.load(spark, d, "w4")
    return kchoice.pick(_gaps(df, dims, b), "first_se")


_RULE_GAPS = "ev as (select regexp_extract(props, '\"k\": ([0-9]+)', 1)::bigint k, floor(\"value\"*100)::bigint q from events), sm as (select k, count(q)::double n, sum(q)::bigint::double s, sum(q*q)::bigint::double s2 from ev group by k), gp as (select k, s/n gap, sqrt(greatest(s2/n-(s/n)*(s/n), 0))/sqrt(n) se from sm)"


@query(f"with {_RULE_GAPS}, a as (select k, gap, lead(gap) over (order by k) n, lead(se) over (order by k) s from gp) select 'first_se' rule, min(k) k from a where gap>=n-s or n is null union all select 'first_max', min(k) from a where gap>=n or n is null union all select 'max', (select k from gp order by gap desc, k limit 1)")
def gap_rules(spark, d):
    """The three rules on a table of means and their errors (in cents, whole numbers until the division) by k of all events."""
    q100 = F.floor(F.col("value") * 100)
    ev = table(spark, d, "events").select(F.get_json_object("props", "$.k").cast("long").alias("k"), q100.alias("q"))
    n, s, s2 = (F.col(c).cast("double") for c in ("n", "s", "s2"))
    sums = ev.groupBy("k").agg(F.count("q").alias("n"), F.sum("q").alias("s"), F.sum(F.col("q") * F.col("q")).alias("s2"))
    gaps = sums.select("k", (s / n).alias("gap"), (F.sqrt(F.greatest(s2 / n - (s / n) * (s / n), F.lit(0.0))) / F.sqrt(n)).alias("se"))
    out = None
    for rule in ("first_se", "first_max", "max"):
        one = kchoice.pick(gaps, rule).select(F.lit(rule).alias("rule"), "k")
        out = one if out is None else out.unionByName(one)
    return out


# -- other detectors ---------------------------------------------------------------------------------------


@query(f"with {q.dense('w4', 20)}, j as (select dim, bin, \"left\", val-lag(val) over (partition by dim order by bin) jump from dense) select dim, bin, round(\"left\",6) \"left\", round(jump,6) jump from j where abs(jump)>=2000")
def edge_detect_1d(spark, d):
    df, dims, b = wl.load(spark, d, "w4")
    hist = answer.dense(answer.grid_histograms(grid.build(df, dims, b, 20), {}, b, 20), grid.edges(spark, b, 20))
    return rounded(contour_alt.edges_1d(hist, 2000.0))


_XY = f"{q.cells('w4', 20)}, xy as (select b_x, b_y, sum(freq)::bigint f from cells group by all)"


@query(f"with {_XY} select b_x, b_y, grad from (select a.b_x, a.b_y, (abs(a.f-coalesce(l.f,0))+abs(a.f-coalesce(u.f,0)))::bigint grad from xy a left join xy l on l.b_x=a.b_x-1 and l.b_y=a.b_y left join xy u on u.b_x=a.b_x and u.b_y=a.b_y-1) where grad>=500")
def edge_detect_2d(spark, d):
    df, dims, b = wl.load(spark, d, "w4")
    return contour_alt.edges_2d(grid.project(grid.build(df, dims, b, 20), ("x", "y")), "x", "y", 500)


@query(f"with recursive {_XY}, dc as (select b_x, b_y, f, b_x*20+b_y id from xy where f>=100), r as (select id, id lab from dc union select n.id, r.lab from r join dc m on m.id=r.id join dc n on abs(m.b_x-n.b_x)+abs(m.b_y-n.b_y)=1), lb as (select id, min(lab) lab from r group by id) select lab::bigint \"cluster\", min(b_x) lo_x, max(b_x) hi_x, min(b_y) lo_y, max(b_y) hi_y, sum(f)::bigint \"rows\" from dc join lb using (id) group by lab")
def grid_components(spark, d):
    df, dims, b = wl.load(spark, d, "w4")
    return contour_alt.grid_clusters(grid.project(grid.build(df, dims, b, 20), ("x", "y")), ("x", "y"), 100, 20)


# -- the experiments ---------------------------------------------------------------------------------------


PUBLISHED_K = 47  # clusters that the published sets had, so that sizes can be compared
FINE = 100  # bins of the one fit that summaries of 20 and 50 bins are made from


def _gap_k(df, dims, b):
    """Clusters by the gap statistic (1 if there are no two distinct points)."""
    return kchoice.chosen(normalise(df, dims, "minmax", b), [f"z_{x}" for x in dims])


def _summaries(df, dims, b, k):
    """{bins: histograms} from one fit; clusters do not depend on bins."""
    fine = contour.fit(df, dims, b, FINE, k).hists
    return {n: contour.kept(contour.coarser(fine, FINE // n)) for n in (20, 50)}


def _all_of(parts):
    out = None
    for p in parts:
        out = p if out is None else out.unionByName(p)
    return out


@query()
def experiment_reduction(spark, d):
    """(workload, n, method, rows_left): how small the summaries are for 20 and 50 bins.  contour has the clusters that the
    gap statistic picks, contour_47 as many as the published sets; a sample has as many rows as the grid."""
    parts = []
    for w in ("w1", "w2", "w3"):
        df, dims, b = wl.load(spark, d, w)
        df = df.select(*dims).persist()
        picked = _gap_k(df, dims, b)
        by_k = {"contour": _summaries(df, dims, b, picked), "contour_47": _summaries(df, dims, b, PUBLISHED_K)}
        for n in (20, 50):
            m = grid.build(df, dims, b, n).count()
            sizes = {"raw": df.count(), "grid": m, "sample": m, **{k: v[n].count() for k, v in by_k.items()}}
            parts += [(w, n, method, rows) for method, rows in sizes.items()]
        df.unpersist()
    return spark.createDataFrame(parts, "workload string, n long, method string, rows_left long")


def distances(df, dims, b, s, n, hists, rows_exact=None):
    """(method, distance) of grid (both corrections), contour and sample from the exact answers to a session."""
    from ..operators import sample

    exact = rows_exact if rows_exact is not None else answer.exact_aligned(df, s, dims)
    cells = grid.build(df, dims, b, n).persist()
    m, total = cells.count(), df.count()
    near = {
        "grid_anchor_last": answer.grid_counts(cells, s, b, n, "anchor_last"),
        "grid_overlap_all": answer.grid_counts(cells, s, b, n),
        "contour": answer.contour_counts(hists, s, b, n),
        "sample": answer.sample_counts(sample.exact(df, m), s, dims, total / max(m, 1)),
    }
    # one job for all methods: they share the session and the exact answers, and most of its time is not the rows'
    found = _all_of([quality.distance_over_session(exact, counts).select(F.lit(method).alias("method"), "distance") for method, counts in near.items()])
    distance = dict(tuple(r) for r in found.collect())
    out = [(method, distance[method]) for method in near]
    cells.unpersist()
    return out


@query()
def experiment_distance(spark, d):
    """(workload, n, method, distance) of grid (both corrections), contour and sample over a session, for 20 and 50 bins.

    The four workloads and the planted boxes with skewed and with correlated rows; clusters by the gap statistic,
    seeds by farthest points.
    """
    rows = []
    for w in ("w1", "w2", "w3", "w4", "w4s", "w4c"):
        df, dims, b = wl.load(spark, d, w)
        df = contour.on_disk(df.select(*dims))
        s = sessions.states(sessions.random_session(spark, b, STEPS.get(w, STEPS["w4"])), b).persist()
        exact = answer.exact_aligned(df, s, dims).persist()
        hists = _summaries(df, dims, b, _gap_k(df, dims, b))
        rows += [(w, n, method, distance) for n in (20, 50) for method, distance in distances(df, dims, b, s, n, hists[n], exact)]
        for t in (exact, s, df):
            t.unpersist()
    return rounded(spark.createDataFrame(rows, "workload string, n long, method string, distance double"))


@query()
def experiment_planted(spark, d):
    """(outliers, k, dim, box, side, truth, off): how far the found contours lie from the planted boxes' own ends, in bins.

    Nothing is given away: clusters by the gap statistic on the rows as they are, seeds by farthest points.  off is the
    distance to the nearest contour of the dimension; with outliers (far rows of their own) they are trimmed first.
    """
    rows = []
    for w in ("w4", "w4o"):
        df, dims, b = wl.load(spark, d, w)
        view = df.persist()
        k = _gap_k(view, dims, b)
        fitted = contour.fit(view, dims, b, 50, k)
        found = contour.edges(fitted.hists, b, 50, 0.05, "outer").collect()
        plain = view.where("not is_outlier") if w == "w4o" else view
        truth = plain.groupBy("box").agg(*[x for dim in dims for x in (F.min(dim).alias(f"lo_{dim}"), F.max(dim).alias(f"hi_{dim}"))]).collect()
        for r in truth:
            for dim in dims:
                for side, end in (("left", r[f"lo_{dim}"]), ("right", r[f"hi_{dim}"])):
                    off = min((abs(e["pos"] - end) for e in found if e["dim"] == dim and e["side"] == side), default=float("nan")) / grid.width(b, dim, 50)
                    rows.append((w == "w4o", k, dim, int(r["box"]), side, float(end), float(off)))
        view.unpersist()
    return rounded(spark.createDataFrame(rows, "outliers boolean, k long, dim string, box long, side string, truth double, off double"))


@query()
def experiment_dimensions(spark, d):
    """(d, cells, contour_rows): rows left as dimensions grow, on the first elements of the vectors (six clusters)."""
    rows = []
    for k in (2, 3, 4, 6, 8, 12, 16):
        dims = [f"e{i}" for i in range(k)]
        df = wl.w5(spark, d, k).select(*dims)
        b = bounds(df, dims)
        fitted = contour.fit(df, dims, b, 20, 6)
        rows.append((k, grid.build(df, dims, b, 20).count(), fitted.hists.count()))
    return spark.createDataFrame(rows, "d long, cells long, contour_rows long")


@query(f"with {q.cells('w15', 20)} select b_price, b_ship_day, b_size, b_nation, freq from cells")
def trip_grid(spark, d):
    df, dims, b = wl.load(spark, d, "w15")
    return grid.build(df, dims, b, 20)
