"""Approximate nearest neighbours by largest inner product: NN-descent and greedy graph search.

Equal vectors are one node (its id is the smallest of them; the smallest ``top + 1`` ids are kept as its
members, which is all that any answer can need), so a vector with many copies is no hot spot.  Vectors travel
as 8-bit codes with one scale each; only the final ranking reads the originals, in double precision.  Before
coding, all vectors are divided by one power of two (that of the largest component), which is exact and keeps
every product of codes in range whatever the size of the vectors.

Building: nodes are sorted by the signs of random projections and compared within blocks of that order, for a
few projections, which gives every node a first list.  Then, round by round, every node v joins its
neighbours (its own list and those that list it, the best ``_JOIN`` of each) with their codes, all pairs of v's
neighbours are scored, and a pair is sent to a node only if it beats the worst entry of that node's list.  Lists
are merged to the best ``degree``.  Rounds end when few entries change, or after ``rounds``.

Searching: a query's beam starts at its own node.  In each round the best unexpanded entries of every beam are
joined with the lists of those nodes (kept partitioned by node for all rounds), scored, and merged into the
beam; a query is done when its beam has no unexpanded entry.  Reverse lists are cut to the best ``degree``
entries.  Every beam entry that the error of the codes leaves possible is ranked by the originals; queries whose
beams are too short, or may have dropped such an entry, are answered by an exact scan in blocks.

A long vector may be in nearly every list.  Nodes that more than a thousandth of all nodes (and ``_HUB``) list are
hubs, of which there are at most a thousand times ``degree``; their rows are dealt over parts in every exchange.
Queries that expand one node at once are cut into groups of bounded size.

Defined cases: vectors that are null, all zero, or hold null or non-finite components take no part, neither
as queries nor as candidates; a shorter vector counts as having zeros beyond its end; with fewer candidates than
``top`` all are returned; ties go to the smaller id; equal rows are one candidate; an empty table gives an empty
result.  Where products overflow double precision, infinite scores tie.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..plans.skew import heavy_keys, join_heavy
from ..session import materialize
from .arrow import whole_groups

DEGREE, ROUNDS, BEAM, EXPAND = 32, 5, 400, 200
_BLOCK, _PROJECTIONS, _JOIN = 512, 3, 20
#: Least rows of a hub, parts of its candidates, and most queries that meet one list at once.
_HUB, _PARTS, _ASKS = 100_000, 32, 1024


def usable(df: DataFrame, vector: str) -> DataFrame:
    """Rows whose vector takes part."""
    v = F.col(vector)
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf")))
    return df.where(v.isNotNull() & finite & F.exists(v, lambda x: x != 0))


def extent(rows: DataFrame) -> tuple[int, int]:
    """The width of the widest vector (column vec), and the power of two that brings all components under 1."""
    width, top = rows.agg(F.max(F.size("vec")), F.max(F.array_max(F.transform("vec", F.abs)))).first()
    return width or 0, int(np.frexp(top)[1]) if top else 0


def _level(vec: str, width: int):
    """The vector with zeros up to ``width``; 0.0 and -0.0 are equal."""
    return F.concat(F.transform(vec, lambda x: x + F.lit(0.0)), F.array_repeat(F.lit(0.0), F.lit(width) - F.size(vec)))


def classes(rows: DataFrame, width: int, top: int) -> DataFrame:
    """``(node, vec, members)`` of each distinct vector of ``rows`` (id, vec); members are its smallest ids."""
    rows = rows.select("id", _level("vec", width).alias("vec")).withColumn("h", F.xxhash64("vec"))
    order = Window.partitionBy("h", "vec").orderBy("id")
    some = rows.withColumn("rn", F.dense_rank().over(order)).where(F.col("rn") <= top + 1)
    grouped = some.groupBy("h", "vec").agg(F.sort_array(F.collect_set("id")).alias("members"))
    return grouped.select(F.get("members", F.lit(0)).alias("node"), "vec", "members")


def _codes(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    scale = np.abs(x).max(1) / 127
    return np.clip(np.rint(x / np.where(scale > 0, scale, 1)[:, None]), -127, 127).astype(np.int8), scale


def encode(nodes: DataFrame, power: int = 0) -> DataFrame:
    """``(node, code, scale, norm, err)``: 8-bit codes of the vectors over 2**power, their lengths and those of what codes miss."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                x = np.ldexp(np.array(batch.column("vec").to_pylist(), np.float64), -power)
                code, scale = _codes(x)
                yield pa.RecordBatch.from_pydict({"node": batch.column("node"), "code": pa.array([c.tobytes() for c in code], pa.binary()), "scale": pa.array(scale), "norm": pa.array(np.linalg.norm(x, axis=1)), "err": pa.array(np.linalg.norm(x - code * scale[:, None], axis=1))})

    return nodes.select("node", "vec").mapInArrow(run, "node long, code binary, scale double, norm double, err double")


def _matrix(column: pa.ChunkedArray | pa.Array) -> np.ndarray:
    """Codes of equal width as a matrix of whole floats, whose products are exact up to a thousand columns."""
    values = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    offsets = np.frombuffer(values.buffers()[1], np.int32)[values.offset : values.offset + len(values) + 1]
    width = offsets[1] - offsets[0]
    return np.frombuffer(values.buffers()[2], np.int8)[offsets[0] : offsets[-1]].reshape(-1, width).astype(np.float32)


_EDGES = "u long, w long, s double"


def _edges(u, w, s) -> pa.RecordBatch:
    return pa.RecordBatch.from_pydict({"u": pa.array(u, pa.int64()), "w": pa.array(w, pa.int64()), "s": pa.array(s, pa.float64())})


def _best(u: np.ndarray, w: np.ndarray, s: np.ndarray, k: int) -> np.ndarray:
    """Indices of the best ``k`` distinct w of each u, sorted by u and rank."""
    order = np.lexsort((w, -s, u))
    u, w = u[order], w[order]
    twin = np.lexsort((np.arange(len(u)), w, u))
    again = np.zeros(len(u), bool)
    tu, tw = u[twin], w[twin]
    again[twin[1:]] = (tu[1:] == tu[:-1]) & (tw[1:] == tw[:-1])
    order, u = order[~again], u[~again]
    if not len(u):
        return order
    start = np.flatnonzero(np.concatenate([[True], u[1:] != u[:-1]]))
    rank = np.arange(len(u)) - np.repeat(start, np.diff(np.concatenate([start, [len(u)]])))
    return order[rank < k]


def _first_lists(codes: DataFrame, n: int, degree: int, seed: int) -> DataFrame:
    bits = max(1, min(40, int(np.ceil(np.log2(max(n, 2) / 64)))))

    def project(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            x = _matrix(batch.column("code"))
            planes = np.random.default_rng(seed).standard_normal((_PROJECTIONS, x.shape[1], bits))
            for rep in range(_PROJECTIONS):
                key = ((x @ planes[rep] > 0) @ (1 << np.arange(bits, dtype=np.int64))) + (rep << 48)
                yield pa.RecordBatch.from_pydict({"key": pa.array(key, pa.int64()), "node": batch.column("node"), "code": batch.column("code"), "scale": batch.column("scale")})

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []

        def blocks():
            nonlocal held
            for batch in batches:
                held.append(batch)
                if sum(b.num_rows for b in held) >= _BLOCK:
                    table = pa.Table.from_batches(held).combine_chunks()
                    full = table.num_rows // _BLOCK * _BLOCK
                    for at in range(0, full, _BLOCK):
                        yield table.slice(at, _BLOCK)
                    held = table.slice(full).to_batches()
            if held:
                yield pa.Table.from_batches(held).combine_chunks()

        def apart():
            """Blocks cut where the projection changes, so that each node is in a block once."""
            for block in blocks():
                rep = block.column("key").to_numpy() >> 48
                cuts = [0, *(np.flatnonzero(rep[1:] != rep[:-1]) + 1).tolist(), block.num_rows]
                for a, b in zip(cuts, cuts[1:], strict=False):
                    yield block.slice(a, b - a)

        for block in apart():
            m = block.num_rows
            if m < 2:
                continue
            block = block.combine_chunks()
            x, scale, node = _matrix(block.column("code")), block.column("scale").to_numpy(), block.column("node").to_numpy()
            g = (x @ x.T) * scale[:, None] * scale[None, :]
            g[node[:, None] == node[None, :]] = -np.inf
            k = min(degree, m - 1)
            near = np.argpartition(-g, k - 1, axis=1)[:, :k]
            s = np.take_along_axis(g, near, 1).ravel()
            ok = np.isfinite(s)
            yield _edges(np.repeat(node, k)[ok], node[near].ravel()[ok], s[ok])

    keyed = codes.mapInArrow(project, "key long, node long, code binary, scale double")
    parts = max(1, min(int(codes.sparkSession.conf.get("spark.sql.shuffle.partitions")), n * _PROJECTIONS // (4 * _BLOCK) + 1))
    return keyed.repartitionByRange(parts, "key", "node").sortWithinPartitions("key", "node").mapInArrow(compare, _EDGES)


def _merge(edges: DataFrame, degree: int, hubs: DataFrame | None = None) -> DataFrame:
    """The best entries of each node's list; a hub's are first chosen in parts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in whole_groups(batches, "u", 200_000):
            u, w, s = (table.column(c).to_numpy() for c in ("u", "w", "s"))
            best = _best(u, w, s, degree)
            yield _edges(u[best], w[best], s[best])

    if hubs is None:
        return edges.repartition("u").sortWithinPartitions("u").mapInArrow(run, _EDGES)
    named = F.broadcast(hubs.select(F.col("w").alias("u"), F.lit(True).alias("hub")))
    part = F.when(F.col("hub"), F.pmod(F.xxhash64("w"), F.lit(_PARTS))).otherwise(0)
    dealt = edges.join(named, "u", "left").select("u", "w", "s", part.alias("part"))
    some, _ = materialize(dealt.repartition("u", "part").sortWithinPartitions("u").mapInArrow(run, _EDGES), "some-lists")
    rest = _merge(some.join(named.drop("hub"), "u", "left_semi"), degree)
    return some.join(named.drop("hub"), "u", "left_anti").unionByName(rest)


def _hubs(graph: DataFrame, n: int, degree: int) -> DataFrame | None:
    """``(w, parts)`` of the nodes that more than a thousandth of all nodes list, written; None where there are none."""
    if n <= _HUB:
        return None
    hubs, _ = materialize(heavy_keys(graph, "w", n, _HUB), "hubs")
    return hubs if hubs.limit(1).count() else None


def _around(edges: DataFrame, forward: int, backward: int) -> DataFrame:
    """``(v, n)``: the neighbours of each node, listed by it or listing it."""
    own = Window.partitionBy("u").orderBy(F.desc("s"), "w")
    back = Window.partitionBy("w").orderBy(F.desc("s"), "u")
    listed = edges.withColumn("r", F.row_number().over(own)).where(F.col("r") <= forward).select(F.col("u").alias("v"), F.col("w").alias("n"))
    lists = edges.withColumn("r", F.row_number().over(back)).where(F.col("r") <= backward).select(F.col("w").alias("v"), F.col("u").alias("n"))
    return listed.unionByName(lists).distinct()


def _with_codes(around: DataFrame, known: DataFrame, hubs: DataFrame | None) -> DataFrame:
    """``around`` (v, n) with what is known of n."""
    return around.join(known, "n") if hubs is None else join_heavy(around, known, "n", hubs.withColumnRenamed("w", "n"), F.col("v"))


def _local_join(edges: DataFrame, codes: DataFrame, n: int, degree: int, hubs: DataFrame | None) -> DataFrame:
    """Better entries for all lists, from pairs of neighbours of one node."""
    worst = edges.groupBy("u").agg(F.min("s").alias("least"), F.count(F.lit(1)).alias("size"))
    worst = worst.select(F.col("u").alias("n"), F.when(F.col("size") >= min(degree, n - 1), F.col("least")).otherwise(F.lit(float("-inf"))).alias("least"))
    known = codes.select(F.col("node").alias("n"), "code", "scale").join(worst, "n", "left")
    met = _with_codes(_around(edges, _JOIN, _JOIN), known, hubs).repartition("v").sortWithinPartitions("v")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in whole_groups(batches, "v", 40_000):
            v, node, scale = (table.column(c).to_numpy() for c in ("v", "n", "scale"))
            x = _matrix(table.column("code"))
            least = np.nan_to_num(table.column("least").to_numpy(), nan=-np.inf)
            start = np.flatnonzero(np.concatenate([[True], v[1:] != v[:-1]]))
            size = np.diff(np.concatenate([start, [len(v)]]))
            most = int(size.max())
            got = []
            for at in range(0, len(start), 256):
                st, sz = start[at : at + 256], size[at : at + 256]
                index = st[:, None] + np.minimum(np.arange(most)[None, :], sz[:, None] - 1)
                real = np.arange(most)[None, :] < sz[:, None]
                g = np.matmul(x[index], x[index].transpose(0, 2, 1)) * scale[index][:, :, None] * scale[index][:, None, :]
                good = (g > least[index][:, :, None]) & real[:, :, None] & real[:, None, :]
                good &= ~np.eye(most, dtype=bool)[None]
                b, i, j = np.nonzero(good)
                got.append((node[index[b, i]], node[index[b, j]], g[b, i, j]))
            u, w, s = (np.concatenate(c) for c in zip(*got, strict=True))
            best = _best(u, w, s, degree)
            yield _edges(u[best], w[best], s[best])

    return met.select("v", "n", "code", "scale", "least").mapInArrow(run, _EDGES)


def build(codes: DataFrame, n: int, degree: int = DEGREE, rounds: int = ROUNDS, seed: int = 11) -> DataFrame:
    """The neighbour graph ``(u, w, s)`` as a written table."""
    graph, path = materialize(_merge(_first_lists(codes, n, degree, seed), degree), "graph")
    total = None
    for _ in range(rounds):
        hubs = _hubs(graph, n, degree)
        graph, path = materialize(_merge(graph.unionByName(_local_join(graph, codes, n, degree, hubs)), degree, hubs), "graph", [path])
        gained = graph.agg(F.sum("s")).first()[0]
        _clean(codes.sparkSession)
        if gained is None or total is not None and gained - total < 1e-3 * abs(total):
            break
        total = gained
    return graph


def _clean(spark: SparkSession) -> None:
    """Let Spark drop the shuffle files of finished rounds."""
    spark.sparkContext._jvm.System.gc()


_BEAM = "q long, w long, s double, state int"


def _merge_beams(entries: DataFrame, beam: int, expand: int) -> DataFrame:
    """The best of each beam; state 1 marks what is expanded, 2 what is to be expanded next."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in whole_groups(batches, "q", 200_000):
            q, w, s, state = (table.column(c).to_numpy() for c in ("q", "w", "s", "state"))
            order = np.lexsort((-state, w, q))
            q, w, s, state = q[order], w[order], s[order], np.minimum(state[order], 1)
            new = np.ones(len(q), bool)
            new[1:] = (q[1:] != q[:-1]) | (w[1:] != w[:-1])
            q, w, s, state = q[new], w[new], s[new], state[new]
            keep = _best(q, w, s, beam)
            q, w, s, state = q[keep], w[keep], s[keep], state[keep]
            open_ = np.flatnonzero(state == 0)
            oq = q[open_]
            start = np.flatnonzero(np.concatenate([[True], oq[1:] != oq[:-1]])) if len(oq) else np.zeros(0, int)
            rank = np.arange(len(oq)) - np.repeat(start, np.diff(np.concatenate([start, [len(oq)]])))
            state[open_[rank < expand]] = 2
            yield pa.RecordBatch.from_pydict({"q": pa.array(q), "w": pa.array(w), "s": pa.array(s), "state": pa.array(state.astype(np.int32))})

    return entries.repartition("q").sortWithinPartitions("q").mapInArrow(run, _BEAM)


def search(queries: DataFrame, graph: DataFrame, codes: DataFrame, n: int, degree: int = DEGREE, beam: int = BEAM, expand: int = EXPAND) -> DataFrame:
    """Beams ``(q, w, s, state)`` of the query nodes (column q) after greedy search, as a written table."""
    known = codes.select(F.col("node").alias("n"), "code", "scale")
    around = _with_codes(_around(graph, degree, degree), known, _hubs(graph, n, degree))
    lists = around.groupBy("v").agg(F.collect_list(F.struct("n", "code", "scale")).alias("list")).persist(StorageLevel.MEMORY_AND_DISK)
    asking = queries.join(codes.withColumnRenamed("node", "q"), "q").select("q", F.col("code").alias("qcode"), F.col("scale").alias("qscale"))
    start = asking.select("q", F.col("q").alias("w"), F.lit(float("inf")).alias("s"), F.lit(2).alias("state"))
    beams, path = materialize(start, "beams")
    # No more than 100,000 nodes can be asked more often than this in one round.
    most = max(_ASKS, expand * beams.count() // 100_000)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = []
            for i in range(batch.num_rows):
                near, ask = batch.column("list")[i].values, batch.column("asks")[i].values
                if not len(near):
                    continue
                g = (_matrix(ask.field("qcode")) @ _matrix(near.field("code")).T) * ask.field("qscale").to_numpy()[:, None] * near.field("scale").to_numpy()[None, :]
                a, b = np.nonzero(g > ask.field("least").to_numpy()[:, None])
                got.append((ask.field("q").to_numpy()[a], near.field("n").to_numpy()[b], g[a, b]))
            if got:
                q, w, s = (np.concatenate(c) for c in zip(*got, strict=True))
                best = _best(q, w, s, beam)
                yield pa.RecordBatch.from_pydict({"q": pa.array(q[best]), "w": pa.array(w[best]), "s": pa.array(s[best]), "state": pa.array(np.zeros(len(best), np.int32))})

    while True:
        least = beams.groupBy("q").agg(F.when(F.count(F.lit(1)) >= beam, F.min("s")).otherwise(F.lit(float("-inf"))).alias("least"))
        front = beams.where("state = 2").select("q", F.col("w").alias("v"))
        crowds = front.groupBy("v").agg(F.count(F.lit(1)).alias("asked")).where(F.col("asked") > most)
        part = F.pmod(F.xxhash64("q"), F.ceil(F.coalesce("asked", F.lit(1)) / most))
        front = front.join(F.broadcast(crowds), "v", "left").select("q", "v", part.alias("part"))
        asks = front.join(least, "q").join(asking, "q").groupBy("v", "part").agg(F.collect_list(F.struct("q", "qcode", "qscale", "least")).alias("asks"))
        found = asks.join(lists, "v").select("list", "asks").mapInArrow(run, _BEAM)
        beams, path = materialize(_merge_beams(beams.unionByName(found), beam, expand), "beams", [path])
        if not beams.where("state = 2").limit(1).count():
            break
    lists.unpersist()
    return beams


def exact_scan(queries: DataFrame, own: DataFrame, n: int, keep: int, power: int = 0) -> DataFrame:
    """``(q, node)``: the ``keep`` best nodes of each query node (column q) by blocks of exact products."""
    asked = queries.join(own.select(F.col("node").alias("q"), "vec"), "q")
    blocks = lambda d, key, size, count, name: d.groupBy(F.pmod(F.xxhash64(key), F.lit(count // size + 1)).alias(f"{name}_block")).agg(F.collect_list(F.struct(F.col(key).alias("id"), "vec")).alias(name))
    pairs = blocks(own.select("node", "vec"), "node", 2048, n, "nodes").crossJoin(blocks(asked, "q", 256, queries.count(), "asks"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                (q, y), (w, x) = ((v.field("id").to_numpy(), np.ldexp(np.array(v.field("vec").to_pylist(), np.float64), -power)) for v in (batch.column("asks")[i].values, batch.column("nodes")[i].values))
                g = y @ x.T
                k = min(keep, len(w))
                near = np.argpartition(-g, k - 1, axis=1)[:, :k]
                yield pa.RecordBatch.from_pydict({"q": pa.array(np.repeat(q, k)), "node": pa.array(w[near].ravel()), "s": pa.array(np.take_along_axis(g, near, 1).ravel())})

    order = Window.partitionBy("q").orderBy(F.desc("s"), "node")
    best = pairs.select("nodes", "asks").mapInArrow(run, "q long, node long, s double")
    return best.withColumn("r", F.row_number().over(order)).where(F.col("r") <= keep).select("q", "node")


def certain(beams: DataFrame, codes: DataFrame, n: int, top: int, beam: int) -> tuple[DataFrame, DataFrame]:
    """Beam entries ``(q, node)`` that may be among the ``top`` best by the error of the codes, and the query nodes
    (column q) whose beams are too short or may have dropped one."""
    most = codes.agg(F.max("err"), F.max("norm")).first()
    far = lambda norm, err: F.col("qnorm") * err + F.col("qerr") * (norm + err) + F.lit(1e-5) * F.col("qnorm") * norm
    sized = beams.join(codes.select(F.col("node").alias("w"), "norm", "err"), "w").join(codes.select(F.col("node").alias("q"), F.col("norm").alias("qnorm"), F.col("err").alias("qerr")), "q")
    sized = sized.withColumn("e", far(F.col("norm"), F.col("err"))).withColumn("other", F.col("w") != F.col("q"))
    order = Window.partitionBy("q", "other").orderBy(F.desc(F.col("s") - F.col("e")))
    sized = sized.withColumn("r", F.row_number().over(order))
    edge = sized.groupBy("q").agg(F.min(F.when(F.col("other") & (F.col("r") == top), F.col("s") - F.col("e"))).alias("edge"), F.count(F.lit(1)).alias("held"), F.min(F.when(F.col("other"), F.col("s"))).alias("last"), F.first(far(F.lit(most[1] or 0.0), F.lit(most[0] or 0.0))).alias("most"))
    edge, _ = materialize(edge, "edges")
    near = sized.join(edge, "q").where(~F.col("other") | F.col("edge").isNull() | (F.col("s") + F.col("e") >= F.col("edge"))).select("q", F.col("w").alias("node"))
    short = F.col("held") < min(top + 1, n)
    return near, edge.where(short | ((F.col("held") >= beam) & (F.col("last") + F.col("most") >= F.col("edge")))).select("q")


def nearest(df: DataFrame, is_query, node: str = "vec_id", vector: str = "embedding", top: int = 20, degree: int = DEGREE, rounds: int = ROUNDS, beam: int = BEAM, expand: int = EXPAND) -> DataFrame:
    """``(query_id, rank, vec_id, score)``: the ``top`` nearest rows of each row that ``is_query`` (a column)."""
    rows = usable(df.select(F.col(node).alias("id"), F.col(vector).cast("array<double>").alias("vec")), "vec").where("id is not null")
    width, power = extent(rows)
    own, _ = materialize(classes(rows, width, top), "classes")
    codes, _ = materialize(encode(own, power), "codes")
    n = codes.count()
    asked = usable(df.where(is_query).select(F.col(node).alias("query_id"), F.col(vector).cast("array<double>").alias("vec")), "vec").where("query_id is not null").distinct()
    asked = asked.select("query_id", _level("vec", width).alias("qvec"))
    same = own.select(F.col("node").alias("q"), "vec", F.xxhash64("vec").alias("h"))
    asked = asked.withColumn("h", F.xxhash64("qvec")).join(same, "h").where(F.col("qvec") == F.col("vec")).select("query_id", "q", "qvec")
    asked, _ = materialize(asked, "asked")
    graph = build(codes, n, degree, rounds)
    beams = search(asked.select("q").distinct(), graph, codes, n, degree, beam, expand)
    near, open_ = certain(beams, codes, n, top, beam)
    if open_.limit(1).count():
        near = near.join(open_, "q", "left_anti").unionByName(exact_scan(open_, own, n, 2 * top + 1, power))
    pairs = near.join(own, "node").join(asked, "q")
    dot = F.aggregate(F.zip_with("qvec", "vec", lambda a, b: a * b), F.lit(0.0), lambda a, b: a + b)
    scored = pairs.select("query_id", dot.alias("score"), F.explode("members").alias("vec_id")).where("vec_id <> query_id")
    rank = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return scored.withColumn("rank", F.row_number().over(rank)).where(F.col("rank") <= top).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
