"""Near duplicates by HyperMinHash registers, banding, estimation and exact confirmation.

1. A document's set holds its distinct five-word shingles (64-bit hashes).  Documents with equal
   sets (equal 128-bit fingerprints) form a class; its smallest id stands for it from here on.
2. For each of `BUCKETS` hash functions the smallest value of the set is kept as a HyperMinHash
   register: the number of leading zeros and the `MANTISSA` bits after the leading one.
3. Registers are cut into bands.  Classes that agree on a band are candidates.  Of up to `SMALL` that agree all pairs
   are estimated at once (step 4) and those that pass are ties; in larger groups each member is tied to the smallest.
   What hangs together by ties is a cluster.
4. Every pair that is compared at all is first estimated: the Jaccard similarity from equal registers, less the
   collisions expected by chance, must lie within eight standard errors of the threshold.
5. Clusters meet in blocks of bounded size, where pairs that pass step 4 are confirmed by intersecting their full
   sets (100 * intersection >= percent * union).  A cluster of one block is compared whole.  Of a larger one every text
   first meets its own block and the cluster's smallest member, which ties near copies together for
   one passage of each text.  Only members outside the main component so far are then compared with all others: registers
   first (256 bytes each), and texts of those that pass.
6. Components of the confirmed links give each document the smallest id it can reach.

The query op4 takes 85 percent, the pipeline's stage 80.  A pair at the threshold misses all bands with
probability (1 - 0.85**4)**32 < 6e-11 in the query and (1 - 0.8**4)**32 < 5e-8 in the stage; its estimate misses step 4
with less than 3e-12 and 6e-13 (binomial tails).  Together: less than 7e-11 and 5e-8.

Null, empty text, text without words: the empty set, linked with nothing.  Fewer than five words: the
whole sequence is the one shingle.  Null id: not linked, component null, kept.  Rows that repeat an id
are one node of the graph (should their texts differ, one of them stands for it), so all rows of a kept id stay,
also in the pipeline.  Empty table: no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import runtime
from .components import components
from .words import U, Words, inside, lean, mix, slices, windows

WIDTH = 5
BUCKETS = 128
MANTISSA = 10
ROWS = 4  # registers in a band
PERCENT = 85  # of the query op4
STAGE_PERCENT = 80
SLACK = 8  # standard errors of an estimate at the threshold
SMALL = 64
BLOCK_DOCS = 256
BLOCK_BYTES = 2 << 20
REGISTER_BLOCK = 2048  # documents whose registers meet in one task

SCHEMA = "doc_id long, n_shingles long, high long, low long, registers binary, bands array<long>, size long"


def shingle_sets(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of all texts, end to end and sorted within each, and n+1 offsets."""
    w = Words(texts, lower=True)
    h, n = w.hashes(), len(w.first) - 1
    run = windows(h, WIDTH)
    at = np.flatnonzero(inside(w.first, WIDTH))
    doc = w.doc_of()
    values, owner = [run[at]], [doc[at]]
    count = w.counts()
    for size in range(1, WIDTH):
        short = w.first[:-1][count == size]
        if len(short):
            whole = windows(h, size)[short]
            values.append(mix(whole + U(size)))
            owner.append(doc[short])
    value, owner = np.concatenate(values), np.concatenate(owner)
    order = np.lexsort((value, owner))
    value, owner = value[order], owner[order]
    new = np.ones(len(value), dtype=bool)
    new[1:] = (value[1:] != value[:-1]) | (owner[1:] != owner[:-1])
    value, owner = value[new], owner[new]
    return value, np.searchsorted(owner, np.arange(n + 1))


def leading_zeros(x: np.ndarray) -> np.ndarray:
    """Leading zero bits of unsigned 64-bit integers (64 for 0)."""
    zeros = np.zeros(x.shape, dtype=np.uint64)
    x = x.copy()
    for step in (32, 16, 8, 4, 2, 1):
        low = x < (U(1) << U(64 - step))
        zeros[low] += U(step)
        x[low] <<= U(step)
    return np.where(x == 0, U(64), zeros)


def registers(values: np.ndarray, at: np.ndarray) -> np.ndarray:
    """HyperMinHash registers (sets x BUCKETS, 16 bits each); empty sets have zeros."""
    filled = np.flatnonzero(np.diff(at) > 0)
    out = np.zeros((len(at) - 1, BUCKETS), dtype=np.uint64)
    if len(filled):
        start = at[:-1][filled]
        salt = mix(np.arange(1, BUCKETS + 1, dtype=np.uint64) * U(0x9E3779B97F4A7C15))
        factor = mix(salt) | U(1)
        with np.errstate(over="ignore"):
            for k in range(BUCKETS):
                x = (values ^ salt[k]) * factor[k]
                x ^= x >> U(32)
                x *= factor[k]
                out[filled, k] = np.minimum.reduceat(x, start)
    zeros = leading_zeros(out)
    # shift out the leading one too, then take the next MANTISSA bits
    body = np.where(zeros < U(63), (out << np.minimum(zeros, U(62))) << U(1), U(0))
    packed = (zeros << U(MANTISSA)) | (body >> U(64 - MANTISSA))
    packed[np.diff(at) == 0] = 0
    return packed.astype(np.uint16)


def band_keys(regs: np.ndarray) -> np.ndarray:
    """One 64-bit key for each band of registers."""
    joined = np.ascontiguousarray(regs).view(np.uint64)  # ROWS * 16 = 64 bits
    number = mix(np.arange(1, joined.shape[1] + 1, dtype=np.uint64))
    return mix(joined ^ number)


def estimate(a: np.ndarray, b: np.ndarray, n: np.ndarray, m: np.ndarray) -> np.ndarray:
    """Jaccard similarity from registers, corrected for registers that agree by chance.

    The minima of sets of n and m other elements fall in one register with probability
    0.7213 n m / (n + m)**2 / 2**MANTISSA (0.7213 = 1 / (2 ln 2), the mean width of a register).
    """
    equal = (a == b).mean(axis=-1)
    chance = 0.7213 * n * m / np.maximum(n + m, 1) ** 2 / 2**MANTISSA
    return (equal - chance) / (1 - chance)


def slack(threshold: float = PERCENT / 100) -> float:
    return threshold - SLACK * np.sqrt(threshold * (1 - threshold) / BUCKETS)


def _sketch(batches):
    for whole in batches:
        for batch in slices(whole, "text", 1 << 20):
            values, at = shingle_sets(batch.column(1))
            count = np.diff(at)
            regs = registers(values, at)
            keys = band_keys(regs).view(np.int64)
            total = np.zeros((2, len(values) + 1), dtype=np.uint64)
            with np.errstate(over="ignore"):
                for k in (0, 1):
                    np.cumsum(mix(values + U(k + 1)), out=total[k, 1:])
                prints = mix((total[:, at[1:]] - total[:, at[:-1]]) ^ mix(count.astype(np.uint64))).view(np.int64)
            bands = pa.ListArray.from_arrays(pa.array(np.arange(len(count) + 1, dtype=np.int32) * keys.shape[1]), pa.array(keys.ravel()))
            size = np.array([len(x) if x else 0 for x in batch.column(1).cast(pa.binary()).to_pylist()], dtype=np.int64)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(count, pa.int64()), pa.array(prints[0]), pa.array(prints[1]), pa.array([r.tobytes() for r in regs], pa.binary()), bands, pa.array(size)],
                names=["doc_id", "n_shingles", "high", "low", "registers", "bands", "size"],
            )


def sketches(docs: DataFrame) -> DataFrame:
    """Size and fingerprint of each document's set, its registers and band keys."""
    return runtime.arrow_map(runtime.id_text(docs), _sketch, SCHEMA)


def _estimated(percent: int):
    """Pairs whose estimate may still reach the threshold."""

    def run(batches):
        lean()
        for b in batches:
            if b.num_rows == 0:
                continue
            regs = [np.frombuffer(b"".join(b.column(i).to_pylist()), dtype=np.uint16).reshape(-1, BUCKETS) for i in (4, 5)]
            n, m = (b.column(i).to_numpy().astype(float) for i in (2, 3))
            ok = (100 * np.minimum(n, m) >= percent * np.maximum(n, m)) & (estimate(*regs, n, m) >= slack(percent / 100))
            yield b.select([0, 1]).filter(pa.array(ok))

    return run


def passing(regs: np.ndarray, n: np.ndarray, other: np.ndarray, m: np.ndarray, percent: int) -> np.ndarray:
    """Which pairs of two lists of sets may reach the threshold, by size and by estimate (a matrix)."""
    out = np.zeros((len(n), len(m)), dtype=bool)
    step = max(1, (32 << 20) // max(1, len(m) * BUCKETS))
    for low in range(0, len(n), step):
        part = slice(low, low + step)
        a = n[part, None]
        near = estimate(regs[part, None, :], other[None, :, :], a, m[None, :]) >= slack(percent / 100)
        out[part] = near & (100 * np.minimum(a, m) >= percent * np.maximum(a, m))
    return out


def forest(linked: np.ndarray) -> list[tuple[int, int]]:
    """A spanning forest of a symmetric matrix of links, breadth first."""
    seen, out = np.zeros(len(linked), dtype=bool), []
    for root in range(len(linked)):
        if seen[root]:
            continue
        seen[root], edge = True, np.array([root])
        while len(edge):
            new = np.flatnonzero(linked[edge].any(axis=0) & ~seen)
            out += zip(edge[linked[np.ix_(edge, new)].argmax(axis=0)].tolist(), new.tolist(), strict=True)
            seen[new], edge = True, new
    return out


def intersections(values: np.ndarray, at: np.ndarray, columns: int = 1 << 13) -> np.ndarray:
    """Sizes of the intersections of all pairs of some sets."""
    n = len(at) - 1
    owner = np.repeat(np.arange(n), np.diff(at))
    _, where, times = np.unique(values, return_inverse=True, return_counts=True)
    shared = times[where] > 1  # a shingle of one document adds to no intersection
    number = np.cumsum(times > 1) - 1
    where, owner = number[where[shared]], owner[shared]
    both = np.zeros((n, n), dtype=np.float64)
    order = np.argsort(where, kind="stable")
    where, owner = where[order], owner[order]
    wide = max(1, min(columns, (16 << 20) // max(4 * n, 1)))
    for low in range(0, int(where[-1]) + 1 if len(where) else 0, wide):
        i, j = np.searchsorted(where, [low, low + wide])
        part = np.zeros((n, wide), dtype=np.float32)
        part[owner[i:j], where[i:j] - low] = 1
        both += part @ part.T
    return both


def confirm(ids: np.ndarray, texts: pa.Array, regs: np.ndarray, n: np.ndarray, percent: int = PERCENT) -> list[tuple[int, int]]:
    """A spanning forest of the links among some documents: pairs that pass the estimate, by their full sets."""
    may = passing(regs, n, regs, n, percent)
    np.fill_diagonal(may, False)
    left = np.flatnonzero(may.any(axis=0))
    if not len(left):
        return []
    values, at = shingle_sets(texts.take(pa.array(left)))
    size, both = np.diff(at), intersections(values, at)
    linked = may[np.ix_(left, left)] & (100 * both >= percent * (size[:, None] + size[None, :] - both))
    return [(int(ids[left[a]]), int(ids[left[b]])) for a, b in forest(linked)]


def _grouped(work, names: list[str]):
    """Rows sorted by (cluster, i, j) come in batches; `work` is given the rest of the columns of each group."""

    def run(batches):
        lean()
        held: list[pa.RecordBatch] = []

        def flush():
            if held:
                t = pa.Table.from_batches(held).combine_chunks()
                held.clear()
                pairs = work(*(t.column(name).chunk(0) for name in names))
                if pairs:
                    a, b = zip(*pairs, strict=True)
                    yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

        last = None
        for b in batches:
            if b.num_rows == 0:
                continue
            keys = np.stack([b.column(i).to_numpy() for i in range(3)], axis=1)
            cuts = np.flatnonzero((keys[1:] != keys[:-1]).any(axis=1)) + 1
            for low, high in zip([0, *cuts.tolist()], [*cuts.tolist(), b.num_rows], strict=True):
                key = tuple(keys[low])
                if key != last:
                    yield from flush()
                    last = key
                held.append(b.slice(low, high - low).select(names))
        yield from flush()

    return run


def _registers_of(column: pa.Array) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), dtype=np.uint16).reshape(-1, BUCKETS)


def _confirmed(percent: int):
    def work(ids, texts, regs, n):
        return confirm(ids.to_numpy(), texts, _registers_of(regs), n.to_numpy().astype(float), percent)

    return _grouped(work, ["doc_id", "text", "registers", "n_shingles"])


def _tied(percent: int):
    """Ties among documents of different components, one of which at least is outside the main one, by registers."""

    def work(ids, regs, n, root, rest):
        r, size = _registers_of(regs), n.to_numpy().astype(float)
        may = passing(r, size, r, size, percent)
        root, rest = root.to_numpy(), rest.to_numpy(zero_copy_only=False)
        may &= (root[:, None] != root[None, :]) & (rest[:, None] | rest[None, :])
        v = ids.to_numpy()
        return [(int(v[a]), int(v[b])) for a, b in forest(may)]

    return _grouped(work, ["doc_id", "registers", "n_shingles", "root", "rest"])


def _candidates(classes: DataFrame, percent: int, many: int) -> DataFrame:
    """Ties (a, b) between classes that must be compared, or meet in one cluster."""
    bands = classes.select("doc_id", F.explode("bands").alias("band"))
    groups = bands.groupBy("band").agg(F.count(F.lit(1)).alias("n"), F.min("doc_id").alias("first")).where("n > 1")
    members = runtime.cut(runtime.spread_join(bands, groups, ["band"], "n", many * (BUCKETS // ROWS)))
    small, large = members.where(F.col("n") <= SMALL), members.where(F.col("n") > SMALL)
    other = small.select("band", F.col("doc_id").alias("other"))
    pairs = small.join(other, "band").where("doc_id < other").select(F.col("doc_id").alias("a"), F.col("other").alias("b")).distinct()
    regs = classes.select("doc_id", "n_shingles", "registers")
    left = regs.toDF("a", "n", "ra")
    right = regs.toDF("b", "m", "rb")
    both = pairs.join(left, "a").join(right, "b").select("a", "b", "n", "m", "ra", "rb")
    near = both.mapInArrow(_estimated(percent), "a long, b long")
    return near.unionByName(large.where("doc_id <> first").select(F.col("first").alias("a"), F.col("doc_id").alias("b")))


def _texts(docs: DataFrame, placed: DataFrame, classes: DataFrame, percent: int) -> DataFrame:
    """Links (a, b) confirmed where placed (doc_id, cluster, i, j) lets texts meet."""
    wanted = placed.select("doc_id").distinct()
    texts = runtime.id_text(docs).join(wanted, "doc_id", "left_semi").groupBy("doc_id").agg(F.min("text").alias("text"))
    texts = texts.join(classes.select("doc_id", "n_shingles", "registers"), "doc_id")
    met = placed.join(texts, "doc_id").select("cluster", "i", "j", "doc_id", "text", "registers", "n_shingles")
    return met.repartition("cluster", "i", "j").sortWithinPartitions("cluster", "i", "j", "doc_id").mapInArrow(_confirmed(percent), "a long, b long")


def _blocks(count: str, size: str | None, docs: int) -> F.Column:
    """Blocks of so many documents, and of BLOCK_BYTES, for a group; one at least unless it is empty."""
    need = F.ceil(F.col(count) / docs)
    if size:
        need = F.greatest(need, F.ceil(F.col(size) / BLOCK_BYTES))
    return F.least(need, F.col(count)).cast("int")


def _against_rest(nodes: DataFrame, docs: int, by_bytes: bool, many: int) -> DataFrame:
    """Pairs of blocks (i, j) for nodes (doc_id, cluster, size, rest …): every member outside the main component
    meets all others of its cluster; members of the main component do not meet each other for their own sake."""
    rest = F.col("rest")
    total = nodes.groupBy("cluster").agg(F.count_if(~rest).alias("n0"), F.sum(F.when(~rest, F.col("size"))).alias("s0"), F.count_if(rest).alias("n1"), F.sum(F.when(rest, F.col("size"))).alias("s1"), F.count(F.lit(1)).alias("n"))
    main, more = (F.coalesce(_blocks(f"n{k}", f"s{k}" if by_bytes else None, docs), F.lit(0)) for k in (0, 1))
    total = total.where("n1 > 0 and n > 1").select("cluster", "n", main.alias("main"), more.alias("more"))
    at = runtime.spread_join(nodes, total, ["cluster"], "n", many)
    block = F.when(rest, F.col("main") + F.pmod(F.xxhash64("doc_id"), F.col("more"))).otherwise(F.pmod(F.xxhash64("doc_id"), F.col("main"))).cast("int")
    others = F.sequence(F.when(rest, F.lit(0)).otherwise(F.col("main")), F.col("main") + F.col("more") - 1)
    out = at.withColumn("block", block).withColumn("other", F.explode(others))
    return out.drop("n", "main", "more").withColumns({"i": F.least("block", "other"), "j": F.greatest("block", "other")}).drop("block", "other")


def links(docs: DataFrame, classes: DataFrame, percent: int, many: int) -> tuple[DataFrame, DataFrame]:
    """Confirmed links (a, b) between classes, of which there are `many` at most, and the components they form.

    Every pair of linked classes is connected by the links.
    """
    of = components(_candidates(classes, percent, many)).select(F.col("node").alias("doc_id"), F.col("root").alias("cluster"))
    nodes = runtime.cut(of.join(classes.select("doc_id", "size"), "doc_id"))
    total = nodes.groupBy("cluster").agg(F.count(F.lit(1)).alias("n"), F.sum("size").alias("bytes"))
    total = runtime.cut(total.select("cluster", "n", _blocks("n", "bytes", BLOCK_DOCS).alias("blocks")))
    at = runtime.spread_join(nodes, total, ["cluster"], "n", many)
    own = F.pmod(F.xxhash64("doc_id"), F.col("blocks")).cast("int")
    hub = total.where("blocks > 1").select(F.col("cluster").alias("doc_id"), "cluster", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("i"))
    placed = at.select("doc_id", "cluster", own.alias("i")).unionByName(hub).distinct().withColumn("j", F.col("i"))
    first = runtime.cut(_texts(docs, placed, classes, percent))
    roots = components(first)
    large = total.where("blocks > 1")
    if large.isEmpty():
        return first, roots
    large = runtime.spread_join(nodes, large, ["cluster"], "n", many).select("doc_id", "cluster", "size")
    rooted = runtime.cut(large.join(roots.toDF("doc_id", "root"), "doc_id", "left").withColumn("root", F.coalesce("root", "doc_id")))
    sized = rooted.groupBy("cluster", "root").agg(F.count(F.lit(1)).alias("n"))
    most = sized.groupBy("cluster").agg(F.max_by("root", F.struct("n", -F.col("root"))).alias("most"), F.sum("n").alias("n"), F.count(F.lit(1)).alias("parts")).where("parts > 1")
    apart = runtime.spread_join(rooted, most, ["cluster"], "n", many).select("doc_id", "cluster", "size", "root", (F.col("root") != F.col("most")).alias("rest"))
    apart = runtime.cut(apart)
    if apart.isEmpty():
        return first, roots
    regs = classes.select("doc_id", "registers", "n_shingles")
    met = _against_rest(apart, REGISTER_BLOCK, False, many).join(regs, "doc_id").select("cluster", "i", "j", "doc_id", "registers", "n_shingles", "root", "rest")
    met = met.repartition("cluster", "i", "j").sortWithinPartitions("cluster", "i", "j", "doc_id")
    again = components(met.mapInArrow(_tied(percent), "a long, b long")).select(F.col("node").alias("doc_id"), F.col("root").alias("cluster"))
    again = runtime.cut(again.join(apart.drop("cluster", "root"), "doc_id"))
    if again.isEmpty():
        return first, roots
    second = runtime.cut(_texts(docs, _against_rest(again, BLOCK_DOCS, True, many).select("doc_id", "cluster", "i", "j"), classes, percent))
    both = first.unionByName(second)
    return both, components(both)


def near_duplicates(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """doc_id, n_shingles, component_id, kept: one row for each row of docs; links from percent similarity on."""
    sketched = runtime.cut(sketches(docs))
    many = sketched.count()
    prints = ["high", "low", "n_shingles"]
    filled = sketched.where("n_shingles > 0 and doc_id is not null")
    rows = filled.select("doc_id", *prints)
    first = runtime.cut(rows.groupBy(*prints).agg(F.min("doc_id").alias("class_id"), F.count(F.lit(1)).alias("n")))
    carried = F.struct("n_shingles", "registers", "bands", "size")
    heads = first.select(F.col("class_id").alias("doc_id"), *prints)
    classes = runtime.cut(filled.join(heads, ["doc_id", *prints]).groupBy("doc_id").agg(F.min(carried).alias("c")).select("doc_id", "c.*"))
    found, roots = links(docs, classes, percent, many)
    # rows that repeat an id with other texts tie their classes together
    mark = F.xxhash64(*prints)
    several = rows.groupBy("doc_id").agg(F.min(mark).alias("x"), F.max(mark).alias("y")).where("x <> y").select("doc_id")
    named = rows.join(several, "doc_id").join(first, prints).select("doc_id", "class_id")
    twice = named.join(named.groupBy("doc_id").agg(F.min("class_id").alias("a")), "doc_id").select("a", F.col("class_id").alias("b"))
    if not several.isEmpty():
        roots = components(found.unionByName(twice))
    of = first.join(roots.toDF("class_id", "component_id"), "class_id", "left").select(*prints, "n", F.coalesce("component_id", "class_id").alias("component_id"))
    member = runtime.spread_join(rows, of, prints, "n", many).groupBy("doc_id").agg(F.min("component_id").alias("component_id"))
    out = sketched.select("doc_id", "n_shingles").join(member, "doc_id", "left")
    out = out.withColumn("component_id", F.coalesce("component_id", "doc_id"))
    return out.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def op4_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components of near-duplicate documents, for all of documents."""
    return near_duplicates(runtime.documents(spark, sf_dir))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage at 80 percent: one document of each component stays (the one with the smallest id)."""
    keep = near_duplicates(docs, STAGE_PERCENT).where("kept").select("doc_id").distinct()
    named = docs.where("doc_id is null").unionByName(docs.join(keep, "doc_id", "left_semi").select(*docs.columns))
    return named
