"""Pieces of DuckDB SQL for the oracles."""

from __future__ import annotations

from .workloads import LOADS, PLANTED_SEEDS


def source(w: str) -> str:
    """CTEs src (rows) and b (one row of domain ends)."""
    dims = LOADS[w].dims
    ends = ", ".join(f'min("{d}") {d}_lo, max("{d}") {d}_hi' for d in dims)
    return f"src as ({LOADS[w].sql}), b as (select {ends} from src)"


def bin_of(d: str, n: int, value: str | None = None) -> str:
    v = value or f'"{d}"'
    return f"(case when {d}_hi<={d}_lo then 0 else greatest(least(floor(({v}-{d}_lo)/({d}_hi-{d}_lo)*{n}),{n - 1}),0) end)::bigint"


def wide(d: str, n: int) -> str:
    return f"(({d}_hi-{d}_lo)/{n})"


def left(d: str, n: int, b: str | None = None) -> str:
    return f"({d}_lo+{b or 'b_' + d}*{wide(d, n)})"


def cells(w: str, n: int, payload: str = "") -> str:
    dims = LOADS[w].dims
    bins = ", ".join(f"{bin_of(d, n)} b_{d}" for d in dims)
    keys = ", ".join(f"b_{d}" for d in dims)
    return f"{source(w)}, g as (select {bins}, src.* from src, b), cells as (select {keys}, count(*) freq{payload} from g group by {keys})"


def low(d: str, share: float = 0.2) -> str:
    return f"({d}_lo+{share}::double*({d}_hi-{d}_lo))"


def high(d: str, share: float = 0.65) -> str:
    return f"({d}_lo+{share}::double*({d}_hi-{d}_lo))"


def cover(d: str, n: int, lo: str | None = None, hi: str | None = None, b: str | None = None) -> str:
    w, at = wide(d, n), left(d, n, b)
    return f"(greatest(0::double, least({hi or high(d)}, {at}+{w}) - greatest({lo or low(d)}, {at}))/{w})"


def anchor(d: str, n: int, lo: str | None = None, hi: str | None = None) -> str:
    at = left(d, n)
    h = hi or high(d)
    return f"(case when {at}>={lo or low(d)} and ({at}<{h} or {h}>={d}_hi) then 1.0::double else 0 end)"


def align(d: str, n: int, x: str) -> str:
    return f"(case when {x}>={d}_hi then {d}_hi else {d}_lo+{bin_of(d, n, x)}*{wide(d, n)} end)"


def product(parts: list[str]) -> str:
    return "*".join(parts) or "1"


def histogram(w: str, n: int, weight, own: bool = False, extra: str = "") -> str:
    """CTE hist(dim, bin, val) under the middle box: the other dimensions' weights."""
    dims = LOADS[w].dims
    parts = []
    for d in dims:
        others = product([weight(e, n) for e in dims if own or e != d])
        parts.append(f"select '{d}' dim, b_{d} bin, sum(freq*{others}) val from cells, b group by all")
    return f"{cells(w, n)}{extra}, hist as ({' union all '.join(parts)})"


def spine(w: str, n: int) -> str:
    """CTE spine(dim, bin, left, right)."""
    parts = [f"select '{d}' dim, i::bigint bin, {d}_lo+i*{wide(d, n)} \"left\", {d}_lo+(i+1)*{wide(d, n)} \"right\" from b, range({n}) t(i)" for d in LOADS[w].dims]
    return f"spine as ({' union all '.join(parts)})"


def dense(w: str, n: int, weight=None, own: bool = False) -> str:
    """CTEs up to dense(dim, bin, left, right, val); weight None: no filter."""
    one = weight or (lambda d, n: "1")
    return f"{histogram(w, n, one, own)}, {spine(w, n)}, dense as (select s.*, coalesce(h.val,0)::double val from spine s left join hist h using (dim, bin))"


def session(w: str, steps: int, seed: int = 42) -> str:
    """CTEs draws, moves(step, dim, side, value) and states(step, moved, lo_d, hi_d …)."""
    dims = LOADS[w].dims
    k = len(dims)
    m = 4294967296
    text = (
        f"d0 as (select i::bigint step, (i::bigint*2654435761+{seed}*40503)%{m} h from range(1,{steps + 1}) t(i)), "
        f"d1 as (select step, ((69069::bigint*h+1)%{m})//65536 a, ((1664525::bigint*h+7)%{m})//65536 bb, ((22695477::bigint*h+13)%{m})//65536 c from d0), "
        f"draws as (select step, (a%{k})::bigint dim, (bb%2)::bigint side, (c%10000)/10000.0::double u from d1), "
    )
    name = "case dim " + " ".join(f"when {i} then '{d}'" for i, d in enumerate(dims)) + " end"
    u = "(case when side=0 then u/2 else (1+u)/2 end)"
    value = "case dim " + " ".join(f"when {i} then {d}_lo+({d}_hi-{d}_lo)*{u}" for i, d in enumerate(dims)) + " end"
    text += f"moves as (select step, {name} dim, side, {value} \"value\" from draws, b), "
    raw = ", ".join(f"max(case when dim='{d}' and side={s} then \"value\" end) {p}_{d}" for d in dims for s, p in ((0, "lo"), (1, "hi")))
    text += f"w0 as (select step, min(dim) moved, {raw} from moves group by step), "
    last = ", ".join(f"coalesce(last_value({p}_{d} ignore nulls) over (order by step rows between unbounded preceding and current row), {d}_{p}) {p}_{d}" for d in dims for p in ("lo", "hi"))
    text += f"states as (select step, moved, {last} from w0, b)"
    return text


def clustered(w: str = "w4", seeds=PLANTED_SEEDS, trim: str = "") -> str:
    """CTEs u (unit-scaled rows) and c (rows with cluster and dist2) by given seeds."""
    dims = LOADS[w].dims
    z = ", ".join(f"(\"{d}\"-{d}_lo)/({d}_hi-{d}_lo) z_{d}" for d in dims)
    return f"{source(w)}, u as (select src.*, {z} from src, b), {assigned('c', 'u', dims, literal_centres(dims, seeds))}"


def literal_centres(dims, seeds) -> list[dict[str, str]]:
    return [{d: f"{v!r}::double" for d, v in zip(dims, s, strict=True)} for s in seeds]


def assigned(name: str, rows: str, dims, centres: list[dict[str, str]], also: str = "") -> str:
    d2 = ["+".join(f"(z_{d}-{c[d]})*(z_{d}-{c[d]})" for d in dims) for c in centres]
    cols = ", ".join(f"{e} q{i}" for i, e in enumerate(d2))
    best = "least(" + ", ".join(f"q{i}" for i in range(len(d2))) + ")"
    pick = "case " + " ".join(f"when q{i}={best} then {i}" for i in range(len(d2))) + " end"
    return f"{name}_q as (select {rows}.*, {cols} from {rows}{also}), {name} as (select * exclude ({', '.join(f'q{i}' for i in range(len(d2)))}), ({pick})::bigint cluster, {best} dist2 from {name}_q)"


def centre_row(name: str, of: str, dims, k: int) -> tuple[str, list[dict[str, str]]]:
    """CTE with one row of all means, and the centres as references to it."""
    cols = ", ".join(f"avg(z_{d}) filter (cluster={i}) m{i}_{d}" for i in range(k) for d in dims)
    return f"{name} as (select {cols} from {of})", [{d: f"m{i}_{d}" for d in dims} for i in range(k)]


def cluster_hists(n: int, w: str = "w4") -> str:
    """CTEs up to hists(cluster, dim, bin, val) of the rows assigned to the given seeds."""
    parts = [f"select cluster, '{d}' dim, {bin_of(d, n)} bin, count(*) val from c, b group by all" for d in LOADS[w].dims]
    return f"{clustered(w)}, hists as ({' union all '.join(parts)})"


def ratios(n: int, how: str = "mass", w: str = "w4") -> str:
    """CTE ratios(cluster, dim, ratio) under the middle box."""
    parts = []
    for d in LOADS[w].dims:
        if how == "mass":
            e = f"sum(val*{cover(d, n, b='bin')})/sum(val)"
        else:
            lo, hi = f"({d}_lo+min(bin)*{wide(d, n)})", f"({d}_lo+(max(bin)+1)*{wide(d, n)})"
            e = f"greatest(0::double, least({high(d)}, {hi})-greatest({low(d)}, {lo}))/({hi}-{lo})"
        ends = ", ".join(f"{d}_{s}" for s in ("lo", "hi"))
        parts.append(f"select cluster, dim, {e} ratio from hists, b where dim='{d}' group by cluster, dim, {ends}")
    return f"ratios as ({' union all '.join(parts)})"
