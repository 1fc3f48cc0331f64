"""Near-duplicate vectors by NN-descent with audited recall.

1. Equal vectors are one node, held by the smallest id, with a count.
2. First neighbour lists: in several random orders (signs of a few random
   projections, then one more projection) every node is compared with those
   just before and after it. Range partitioning keeps each order balanced.
3. Refinement: around each node, its neighbours and those that list it are
   compared with each other, and better neighbours replace worse ones. A list
   whose last entry still reaches the threshold is saturated and may grow to
   twice its length.
4. Lists only steer the search. Every pair found at the threshold counts, listed
   or not: each batch of compared vectors hands on a spanning forest of its links,
   which ties as much as all of them. The connected components of all ties are
   the classes. Saturated nodes are then compared with the nodes of all other
   classes exactly, as their lists had no room for links that lead elsewhere.
5. Audit: a sample of all nodes and one of nodes with links or near ones are
   compared with all nodes. It grows until it has seen enough true links or holds
   all nodes. While fewer of these links than asked for lie inside a class, or
   fewer than asked for of those that lists have room for are listed, further
   orders and rounds are added; if that does not help, all nodes are compared
   with all others exactly.
6. Inside each class all pairs are compared once more in blocks, without writing
   a pair: the counts of links are those of the whole class.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .components import components
from .scratch import Scratch

_EDGES = "a bigint, b bigint, sim double"
#: The similarity written for a tie: the two ends are in one class, linked or not.
_TIE = -2.0


def _matrix(column) -> np.ndarray:
    """An Arrow list column as a matrix of unit rows."""
    flat = column.flatten() if not isinstance(column, pa.ChunkedArray) else column.combine_chunks().flatten()
    x = flat.to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(column), -1)
    return x / np.sqrt(np.einsum("ij,ij->i", x, x))[:, None]


def _edge_batches(a, b, sim, size: int = 200_000):
    for at in range(0, len(a), size):
        yield pa.RecordBatch.from_arrays([pa.array(a[at : at + size], pa.int64()), pa.array(b[at : at + size], pa.int64()), pa.array(sim[at : at + size], pa.float64())], names=["a", "b", "sim"])


def _forest(ids: np.ndarray, i: np.ndarray, j: np.ndarray):
    """Ties that connect the same ids as the links between places ``i`` and ``j``, fewer than there are ids."""
    label, before = np.arange(len(ids)), None
    while before is None or not np.array_equal(label, before):
        before = label.copy()
        low = np.minimum(label[i], label[j])
        np.minimum.at(label, before[i], low)
        np.minimum.at(label, before[j], low)
        label = label[label]
    tied = np.flatnonzero(label != np.arange(len(ids)))
    return ids[tied], ids[label[tied]]


def usable(vectors: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    """``(id, vec, ok)`` with vectors of doubles; not ok: null, empty, zero, or with null or non-finite parts.

    A vector whose largest part is so large or small that squares would leave the
    range of doubles is divided by that part, which changes no cosine.
    """
    v = vectors.select(F.col(id_col).cast("bigint").alias("id"), F.col(vec_col).cast("array<double>").alias("vec"))
    sound = F.forall("vec", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    top = F.array_max(F.transform("vec", lambda x: F.abs(x)))
    v = v.withColumn("ok", F.coalesce(sound & (top > 0), F.lit(False))).withColumn("top", F.when(F.col("ok"), top))
    return v.select("id", F.when((F.col("top") > 1e120) | (F.col("top") < 1e-120), F.transform("vec", lambda x: x / F.col("top"))).otherwise(F.col("vec")).alias("vec"), "ok")


def _keys(dims: int, orders: int, bits: int, seed: int):
    """For each row: one row per order, with its sign key and place."""
    rng = np.random.default_rng(seed)
    planes = rng.standard_normal((orders, dims, bits + 1))

    def run(parts):
        weights = 1 << np.arange(bits, dtype=np.int64)
        for part in parts:
            for at in range(0, part.num_rows, 2000):
                own = part.slice(at, 2000)
                x = _matrix(own.column(1))
                for k in range(orders):
                    p = x @ planes[k]
                    key = ((p[:, :bits] > 0) * weights).sum(axis=1)
                    yield pa.RecordBatch.from_arrays([own.column(0), own.column(1), pa.array(np.full(len(x), k), pa.int32()), pa.array(key, pa.int64()), pa.array(p[:, bits], pa.float64())], names=["id", "vec", "turn", "key", "place"])

    return run


def _sweep(reach: int, threshold: float):
    """Sorted rows: similarities to the next ``reach`` rows, and ties of those at the threshold."""

    def run(parts):
        ids, x = np.zeros(0, np.int64), None
        for part in parts:
            for at in range(0, part.num_rows, 4000):
                own = part.slice(at, 4000)
                new, m = own.column(0).to_numpy(), _matrix(own.column(1))
                old = len(ids)
                ids = np.concatenate([ids, new])
                x = m if x is None else np.concatenate([x, m])
                linked = []
                for d in range(1, reach + 1):
                    lo = max(0, old - d)
                    if len(ids) - d <= lo:
                        continue
                    sim = np.einsum("ij,ij->i", x[lo : len(ids) - d], x[lo + d :])
                    a, b = ids[lo : len(ids) - d], ids[lo + d :]
                    keep = a != b
                    linked.append(lo + np.flatnonzero(keep & (sim >= threshold)))
                    linked.append(linked[-1] + d)
                    yield from _edge_batches(np.concatenate([a[keep], b[keep]]), np.concatenate([b[keep], a[keep]]), np.concatenate([sim[keep], sim[keep]]))
                if linked:
                    a, b = _forest(ids, np.concatenate(linked[::2]), np.concatenate(linked[1::2]))
                    yield from _edge_batches(a, b, np.full(len(a), _TIE))
                ids, x = ids[-reach:], x[-reach:]

    return run


def _local_join(most: int, threshold: float):
    """Rows by pivot: members are compared with each other; those better than a member's last neighbour are told, and ties of all at the threshold."""

    def run(parts):
        held: list = []

        def compare(rows):
            ids = rows.column(1).to_numpy()
            last = rows.column(3).to_numpy()
            pivots = rows.column(0).to_numpy()
            x = _matrix(rows.column(2))
            cuts = np.flatnonzero(np.concatenate([[True], pivots[1:] != pivots[:-1], [True]]))
            out_a, out_b, out_s = [], [], []
            tied_a, tied_b = [], []
            for lo, hi in zip(cuts[:-1], cuts[1:]):
                n = hi - lo
                if n < 2:
                    continue
                s = x[lo:hi] @ x[lo:hi].T
                np.fill_diagonal(s, -2)
                a, b = _forest(ids[lo:hi], *np.nonzero(s >= threshold))
                tied_a.append(a)
                tied_b.append(b)
                if n - 1 > most:
                    floor = np.partition(s, n - most, axis=1)[:, n - most]
                    good = s >= np.maximum(floor, last[lo:hi])[:, None]
                else:
                    good = s >= last[lo:hi][:, None]
                i, j = np.nonzero(good & (s > -2))
                out_a.append(ids[lo + i])
                out_b.append(ids[lo + j])
                out_s.append(s[i, j])
            if out_a:
                a, b, s = map(np.concatenate, (out_a, out_b, out_s))
                order = np.lexsort((b, a))
                a, b, s = a[order], b[order], s[order]
                one = np.concatenate([[True], (a[1:] != a[:-1]) | (b[1:] != b[:-1])]) & (a != b)
                yield from _edge_batches(a[one], b[one], s[one])
                a, b = np.concatenate(tied_a), np.concatenate(tied_b)
                yield from _edge_batches(a, b, np.full(len(a), _TIE))

        for part in parts:
            for at in range(0, part.num_rows, 5000):
                rows = pa.RecordBatch.from_arrays([part.column(k).slice(at, 5000) for k in range(4)], names=["pivot", "id", "vec", "last"])
                table = pa.Table.from_batches([*held, rows]).combine_chunks().to_batches()[0]
                pivots = table.column(0).to_numpy()
                cut = int(np.searchsorted(pivots, pivots[-1]))
                if cut:
                    yield from compare(table.slice(0, cut))
                held = [table.slice(cut)]
        if held:
            yield from compare(pa.Table.from_batches(held).combine_chunks().to_batches()[0])

    return run


def _best(edges: DataFrame, limits: DataFrame | None, length: int) -> DataFrame:
    """The ``length`` best neighbours of each node, or as many as its own limit, and every tie."""
    one = edges.groupBy("a", "b", (F.col("sim") == _TIE).alias("tie")).agg(F.max("sim").alias("sim"))
    # each tie is a group of its own, so no limit reaches it
    rank = F.row_number().over(Window.partitionBy("a", F.when(F.col("tie"), F.col("b"))).orderBy(F.desc("sim"), "b"))
    ranked = one.withColumn("rank", rank)
    if limits is None:
        return ranked.where(F.col("rank") <= length).select("a", "b", "sim")
    return ranked.join(limits, "a", "left").where(F.col("rank") <= F.coalesce("limit", F.lit(length))).select("a", "b", "sim")


def _block_counts(threshold: float):
    """Rows of one pair of blocks, side 0 before side 1: weighted numbers of links of each id."""

    def run(table):
        side = table.column("side").to_numpy()
        left, right = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
        x, ids, weight = _matrix(table.column("vec")), table.column("id").to_numpy(), table.column("n").to_numpy()
        if len(right):
            s = x[left] @ x[right].T >= threshold
            who = np.concatenate([ids[left], ids[right]])
            links = np.concatenate([s @ weight[right], weight[left] @ s])
        else:
            s = x[left] @ x[left].T >= threshold
            np.fill_diagonal(s, False)
            who, links = ids[left], s @ weight[left]
        return pa.table({"id": pa.array(who, pa.int64()), "links": pa.array(links.astype(np.int64), pa.int64())})

    return run


def _true_links(ids: np.ndarray, classes: np.ndarray, x: np.ndarray, threshold: float):
    """Rows ``(id, vec, component)`` against the sample: for each of it, its true links and those inside its class."""

    def run(parts):
        total, inside = np.zeros(len(ids), np.int64), np.zeros(len(ids), np.int64)
        for part in parts:
            for at in range(0, part.num_rows, 1000):
                own = part.slice(at, 1000)
                s = (x @ _matrix(own.column(1)).T >= threshold) & (ids[:, None] != own.column(0).to_numpy())
                total += s.sum(axis=1)
                inside += (s & (classes[:, None] == own.column(2).to_numpy())).sum(axis=1)
        some = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(c[some], pa.int64()) for c in (ids, total, inside)], names=["id", "total", "inside"])

    return run


def _other_classes(ids: np.ndarray, cells: np.ndarray, x: np.ndarray, threshold: float):
    """Rows ``(id, vec, component)`` against the given vectors: ties between classes with a link across.

    Vectors of one class and cell lie together. A cell is left out for a row only
    if its angle to the cell's centre exceeds the cell's radius by more than a
    link may span, so no link is missed.
    """
    starts = np.flatnonzero(np.concatenate([[True], (ids[1:] != ids[:-1]) | (cells[1:] != cells[:-1])]))
    ends, owner = np.append(starts[1:], len(ids)), ids[starts]
    centres = np.add.reduceat(x, starts, axis=0)
    norms = np.linalg.norm(centres, axis=1)
    centres /= np.maximum(norms, 1e-12)[:, None]
    least = np.minimum.reduceat(np.einsum("ij,ij->i", x, np.repeat(centres, ends - starts, axis=0)), starts)
    angle = np.arccos(np.clip(least, -1, 1)) + np.arccos(np.clip(threshold, -1, 1))
    bound = np.where((angle < np.pi) & (norms > 1e-9), np.cos(np.minimum(angle, np.pi)) - 1e-7, -2.0)

    def run(parts):
        known: set = set()
        for part in parts:
            for at in range(0, part.num_rows, 1000):
                own = part.slice(at, 1000)
                m, classes = _matrix(own.column(1)), own.column(2).to_numpy()
                near = (centres @ m.T >= bound[:, None]) & (owner[:, None] != classes)
                fresh: set = set()
                for k in np.flatnonzero(near.any(axis=1)):
                    rows = np.flatnonzero(near[k])
                    hit = (x[starts[k] : ends[k]] @ m[rows].T >= threshold).any(axis=0)
                    fresh.update((int(owner[k]), int(c)) for c in np.unique(classes[rows[hit]]))
                fresh -= known
                known |= fresh
                a, b = (np.array([p[k] for p in fresh], np.int64) for k in (0, 1))
                yield from _edge_batches(a, b, np.full(len(a), _TIE))

    return run


def near_vectors(vectors: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding", *, report: list[dict] | None = None, **options) -> DataFrame:
    """``(vec_id, n_links, component_id, kept)`` for every row with an id.

    Two vectors are linked if they have the same length and their cosine in
    double precision is at least ``threshold``. Unusable vectors (null, empty,
    zero, or with null or non-finite parts) have no links. Rows with a null id
    are left out; rows with the same id count as copies of one vector only if
    their vectors are equal. Equal vectors link with each other. Each length is
    searched by itself, one after the other. ``report`` takes one dictionary for
    each length: ``dims``, ``nodes``, the true links of the audit's sample
    (``links``), the shares of them found (``inside`` a class, ``listed``), the
    number of ``passes``, and whether everything was compared (``exact``). Other
    options are those of ``_search``.
    """
    scratch = Scratch(vectors.sparkSession, "vectors")
    told = usable(vectors, id_col, vec_col).where("id is not null")
    sound = told.where("ok")
    lengths = [r[0] for r in sound.groupBy(F.size("vec").alias("dims")).count().orderBy(F.desc("count"), "dims").collect()]
    out = told.where(~F.col("ok")).select("id", F.lit(0).cast("bigint").alias("n_links"), F.col("id").alias("component_id"))
    for dims in lengths:
        found, audit = _search(sound.where(F.size("vec") == dims), dims, Scratch(vectors.sparkSession, f"vectors-{dims}"), **options)
        out = out.unionByName(found)
        if report is not None:
            report.append(audit)
    return scratch.save(out.select(F.col("id").alias("vec_id"), F.col("n_links").cast("bigint").alias("n_links"), "component_id", (F.col("id") == F.col("component_id")).alias("kept")), "out")


def _search(sound: DataFrame, dims: int, scratch: Scratch, *, threshold: float = 0.95, length: int = 12, orders: int = 12, reach: int = 12, rounds: int = 2, recall: float = 0.98, audited: int = 512, least_seen: int = 200, extra: int = 3, block: int = 1024, seed: int = 11) -> tuple[DataFrame, dict]:
    """``(id, n_links, component_id)`` of usable vectors of ``dims`` parts, and what the audit saw.

    Half of the 2 x ``audited`` nodes whose links are checked against all vectors
    are drawn from all, half from those with the best neighbours; eight times as
    many, up to 64 times, while they have fewer than ``least_seen`` links.
    ``extra`` bounds the number of further passes if fewer than ``recall`` of the
    links are found, before everything is compared with everything.
    """
    copies = scratch.save(sound.groupBy("vec").agg(F.min("id").alias("rep"), F.count("*").alias("n")), "copies")
    nodes = scratch.save(copies.select(F.col("rep").alias("id"), "vec", F.col("n")), "nodes")
    n_nodes = nodes.count()
    members = scratch.save(sound.select("id", "vec").join(copies, "vec").select("id", "rep", "n"), "members")
    bits = int(np.clip(np.log2(max(n_nodes, 2) / 48), 1, 30))

    def swept(k: int) -> DataFrame:
        keyed = nodes.select("id", "vec").mapInArrow(_keys(dims, orders, bits, seed + k), "id bigint, vec array<double>, turn int, key bigint, place double")
        sort = ["turn", "key", "place", "id"]
        return keyed.repartitionByRange(*sort).sortWithinPartitions(*sort).select("id", "vec").mapInArrow(_sweep(reach, threshold), _EDGES)

    def refined(lists: DataFrame) -> DataFrame:
        last = lists.groupBy("a").agg(F.min("sim").alias("low"), F.count("*").alias("m"))
        member = nodes.select("id", "vec").join(last.select(F.col("a").alias("id"), F.when(F.col("m") >= length, F.col("low")).otherwise(F.lit(-1.0)).alias("last")), "id", "left").withColumn("last", F.coalesce("last", F.lit(-1.0)))
        back = F.row_number().over(Window.partitionBy("b").orderBy(F.desc("sim"), "a"))
        listed = lists.withColumn("rank", back).where(F.col("rank") <= length).select(F.col("b").alias("pivot"), F.col("a").alias("id"))
        seats = lists.select(F.col("a").alias("pivot"), F.col("b").alias("id")).union(listed).union(nodes.select(F.col("id").alias("pivot"), "id")).distinct()
        rows = seats.join(member, "id").select("pivot", "id", "vec", "last").repartition("pivot").sortWithinPartitions("pivot")
        return rows.mapInArrow(_local_join(2 * length, threshold), _EDGES)

    found: list[DataFrame] = []

    def listed(best: DataFrame, name: str) -> DataFrame:
        found.append(scratch.save(best, name))
        return found[-1].where(F.col("sim") > _TIE)

    lists = listed(_best(swept(0), None, length), "lists-0")
    step = 0

    def refine() -> None:
        nonlocal lists, step
        full = lists.groupBy("a").agg(F.count("*").alias("m"), F.min("sim").alias("low"))
        limits = full.select("a", F.when((F.col("low") >= threshold) & (F.col("m") >= length), F.least(2 * F.col("m"), F.lit(8 * length))).otherwise(F.lit(length)).alias("limit"))
        step += 1
        lists = listed(_best(lists.unionByName(refined(lists)), limits, length), f"lists-{step}")

    for _ in range(rounds):
        refine()

    def all_ties() -> DataFrame:
        ties = [x.where((F.col("sim") >= threshold) | (F.col("sim") == _TIE)).select("a", "b") for x in found]
        return reduce(DataFrame.union, ties).distinct()

    def merged(classes: DataFrame, chosen: DataFrame, name: str) -> DataFrame:
        """``classes``, joined wherever a chosen node has a link to a node of another class."""
        seat = F.coalesce("component", "id").alias("component")
        seated = scratch.save(nodes.join(classes, "id", "left").select("id", "vec", seat), f"seated-{name}")
        sizes = seated.join(chosen, "id").groupBy("component").agg(F.ceil(F.count("*") / block).cast("int").alias("cells"))
        put = seated.join(chosen, "id").join(sizes, "component").withColumn("cell", F.pmod(F.xxhash64("id"), F.col("cells")).cast("int"))
        put = scratch.save(put, f"chosen-{name}")
        # so many that a chunk of vectors has about 8 MB on the driver and in each task
        chunks = -(-put.count() * dims // 1_000_000)
        ties = [classes.select(F.col("id").alias("a"), F.col("component").alias("b"))]
        for k in range(chunks):
            own = put.where(F.pmod(F.xxhash64("component", "cell"), F.lit(chunks)) == k).orderBy("component", "cell").select("component", "cell", "vec").toArrow().combine_chunks()
            if own.num_rows:
                told = own.column("component").to_numpy(), own.column("cell").to_numpy(), _matrix(own.column("vec"))
                ties.append(scratch.save(seated.mapInArrow(_other_classes(*told, threshold), _EDGES), f"across-{name}-{k}").select("a", "b"))
        out = scratch.save(components(reduce(DataFrame.union, ties), scratch, f"cc-{name}"), f"classes-{name}")
        scratch.drop(f"seated-{name}", f"chosen-{name}", *[f"across-{name}-{k}" for k in range(chunks)])
        return out

    def classified() -> DataFrame:
        full = lists.groupBy(F.col("a").alias("id")).agg(F.min("sim").alias("low"), F.count("*").alias("m")).where((F.col("low") >= threshold) & (F.col("m") >= length)).select("id")
        return merged(scratch.save(components(all_ties(), scratch, f"cc-{step}"), f"classes-{step}"), full, f"full-{step}")

    def audit(classes: DataFrame, size: int) -> tuple[int, float, float]:
        """Links seen, the share of them inside a class, and the share listed of those that lists of ``length`` hold."""
        luck = F.xxhash64("id", F.lit(seed))
        near = lists.groupBy(F.col("a").alias("id")).agg(F.max("sim").alias("top"))
        drawn = nodes.select("id").orderBy(luck).limit(size).union(near.orderBy(F.desc(F.least("top", F.lit(threshold))), luck).select("id").limit(size)).distinct()
        seated = nodes.join(classes, "id", "left").select("id", "vec", F.coalesce("component", "id").alias("component"))
        rows = seated.join(drawn, "id").toArrow().combine_chunks()
        ids, own, x = rows.column("id").to_numpy(), rows.column("component").to_numpy(), _matrix(rows.column("vec"))
        some = lists.where(F.col("sim") >= threshold).join(drawn, F.col("a") == F.col("id")).groupBy("id").agg(F.count("*").alias("listed"))
        seen = seated.mapInArrow(_true_links(ids, own, x, threshold), "id bigint, total bigint, inside bigint").groupBy("id").agg(F.sum("total").alias("total"), F.sum("inside").alias("inside"))
        room = F.least("total", F.lit(length))
        total, inside, fits, got = seen.join(some, "id", "left").agg(F.sum("total"), F.sum("inside"), F.sum(room), F.sum(F.least(room, F.coalesce("listed", F.lit(0))))).first()
        return total or 0, (inside or 0) / (total or 1), (got or 0) / (fits or 1)

    told_by_audit = {"dims": dims, "nodes": n_nodes, "links": 0, "inside": None, "listed": None, "passes": 0, "exact": False}

    def enough(classes: DataFrame) -> bool:
        size = audited
        while n_nodes:
            total, inside, listed_share = audit(classes, size)
            if total >= least_seen or size >= min(n_nodes, 64 * audited):
                told_by_audit.update({"links": total, "inside": inside if total else None, "listed": listed_share if total else None})
                return not total or min(inside, listed_share) >= recall
            size *= 8
        return True

    classes = classified()
    passed = enough(classes)
    for k in range(1, extra + 1):
        if passed:
            break
        step += 1
        told_by_audit["passes"] = k
        lists = listed(_best(lists.unionByName(swept(k)), None, 2 * length), f"lists-{step}")
        refine()
        classes = classified()
        passed = enough(classes)
    if not passed:
        classes = merged(classes, nodes.select("id"), "all")
        told_by_audit["exact"] = True
    sizes = classes.groupBy("component").agg(F.count("*").alias("size")).select("component", F.ceil(F.col("size") / block).cast("int").alias("blocks"))
    seated = nodes.join(classes, "id").join(sizes, "component").withColumn("own", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int"))
    pairs = seated.select("component", "id", "vec", "n", "own", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other"))
    dealt = pairs.select("component", "id", "vec", "n", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), F.when(F.col("own") <= F.col("other"), 0).otherwise(1).alias("side"))
    counted = dealt.groupBy("component", "i", "j").applyInArrow(_block_counts(threshold), "id bigint, links bigint").groupBy("id").agg(F.sum("links").alias("links"))
    per_rep = counted.join(classes, "id").select(F.col("id").alias("rep"), "links", "component")
    linked = members.join(per_rep, "rep", "left").select("id", (F.coalesce("links", F.lit(0)) + F.col("n") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component_id"))
    out = scratch.save(linked, "out")
    scratch.drop("copies", "nodes", "members")
    scratch.drop_like("classes-", "lists-", "cc-")
    return out, told_by_audit
