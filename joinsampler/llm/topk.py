"""Exact top-k inner products: vectors by descending length, rotated partial sums, Cauchy-Schwarz bounds."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import discard, materialize

SCALE = 1024
#: Vectors of one strip and queries of one block: a task holds one of each.
STRIP, BLOCK = 8192, 256
#: Candidates whose bounds are looked at together; leading rotated components of a partial sum.
STEP, HEAD = 512, 16
LONG = 2**63


def integer_vectors(vectors: DataFrame, id_col: str, vec_col: str, scale: int = SCALE) -> DataFrame:
    """vec_id, v (floor(scale * x) as array<double>, whole numbers), for vectors without null, NaN or infinite components.

    A double holds every such floor exactly; a product with ``scale`` that is no longer finite raises an error.
    """
    x = F.transform(F.col(vec_col).cast("array<double>"), lambda c: c)
    bad = lambda c: F.isnan(c) | (F.abs(c) == F.lit(float("inf")))
    ok = F.col(vec_col).isNotNull() & ~F.exists(x, lambda c: c.isNull() | bad(c)) & F.col(id_col).isNotNull()
    # floor() of Spark gives a long: beyond 2**53 a double is a whole number already
    floor = lambda c: F.when(F.abs(c * float(scale)) < 2.0**53, F.floor(c * float(scale)).cast("double")).otherwise(c * float(scale))
    v = F.transform(x, lambda c: F.when(bad(c * float(scale)), F.raise_error(F.lit("a component is too large to scale")).cast("double")).otherwise(floor(c)))
    return vectors.filter(ok).select(F.col(id_col).cast("long").alias("vec_id"), v.alias("v"))


def _matrix(column: pa.Array, d: int) -> np.ndarray:
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    flat = column.flatten().to_numpy(zero_copy_only=False)
    n = np.diff(column.offsets.to_numpy())
    if len(n) and (n == d).all():
        return flat.reshape(-1, d).astype(np.float64)
    out = np.zeros((len(column), d))
    at = 0
    for i, k in enumerate(n):
        out[i, :k] = flat[at : at + k]
        at += k
    return out


def _rotation(rows: DataFrame, d: int, unit: float) -> np.ndarray:
    """Right singular vectors of all vectors, from their d x d Gram matrix (summed in Spark)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        g = np.zeros((d, d))
        for b in batches:
            m = _matrix(b.column(0), d) / unit
            g += m.T @ m
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(d * d, dtype=np.int32)), pa.array(g.ravel())], ["i", "g"])

    got = rows.select("v").mapInArrow(run, "i int, g double").groupBy("i").agg(F.sum("g").alias("g")).orderBy("i").toArrow()
    gram = got.column("g").to_numpy().reshape(d, d) if got.num_rows else np.eye(d)
    return np.linalg.eigh((gram + gram.T) / 2)[1][:, ::-1]


def _packed(rows: DataFrame, d: int, size: int) -> DataFrame:
    """part, no, n, longest, ids, vecs: runs of ``size`` rows at most of each partition, in its order."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        part, no = -1, 0

        def done(n: int) -> pa.RecordBatch:
            nonlocal held, no
            ids, norms, m = (np.concatenate(x) for x in zip(*held, strict=True))
            held = [(ids[n:], norms[n:], m[n:])] if len(ids) > n else []
            no += 1
            cols = [pa.array([part], pa.int32()), pa.array([no], pa.int32()), pa.array([min(n, len(ids))], pa.int32()), pa.array([norms[0]]), pa.array([ids[:n].tobytes()], pa.binary()), pa.array([m[:n].tobytes()], pa.binary())]
            return pa.RecordBatch.from_arrays(cols, ["part", "no", "n", "longest", "ids", "vecs"])

        for b in batches:
            if len(b):
                part = b.column(0)[0].as_py()
                held.append((b.column(1).to_numpy(), b.column(2).to_numpy(), _matrix(b.column(3), d)))
            while sum(len(x[0]) for x in held) >= size:
                yield done(size)
        if held:
            yield done(size)

    return rows.withColumn("part", F.spark_partition_id()).select("part", "vec_id", "norm", "v").mapInArrow(run, "part int, no int, n int, longest double, ids binary, vecs binary")


def _strips(rows: DataFrame, d: int, n: int) -> tuple[DataFrame, int]:
    """strip, longest, ids, vecs; and their number. Strips are numbered from 0, the longest vectors first."""
    dealt = rows.repartitionByRange(max(1, -(-n // STRIP)), F.desc("norm"), F.col("vec_id")).sortWithinPartitions(F.desc("norm"), "vec_id")
    packed = materialize(_packed(dealt, d, STRIP), "topk-packed")
    order = packed.groupBy("part").agg(F.max("no").cast("long").alias("k"))
    order = order.withColumn("base", F.coalesce(F.sum("k").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))  # a row for each 8,192 vectors
    strips = packed.join(order.select("part", "base"), "part").select((F.col("base") + F.col("no") - 1).alias("strip"), "longest", "ids", "vecs")
    return strips, packed.count()


def search_strip(qi: np.ndarray, q: np.ndarray, ci: np.ndarray, c: np.ndarray, rotation: np.ndarray, k: int, floors: np.ndarray | None = None, unit: float = 1.0) -> list[tuple[int, int, int]]:
    """(query, candidate, score) of the k best of one strip for each query; candidates come longest first.

    ``floors``: scores (over unit**2) that a candidate must reach to matter, from strips seen before. A step of
    candidates stays out for a query if the longest cannot reach its k-th score; of the rest, one is looked at
    only if the partial sum over leading rotated components, plus the product of the lengths of what is left,
    reaches it. What passes is scored in whole numbers, so that rounding cannot change a result.
    """
    qs, cs = q / unit, c / unit
    qr, cr = qs @ rotation, cs @ rotation
    qn, cn = np.sqrt((qs**2).sum(1)), np.sqrt((cs**2).sum(1))
    head = min(HEAD, q.shape[1])
    qt, ct = np.sqrt((qr[:, head:] ** 2).sum(1)), np.sqrt((cr[:, head:] ** 2).sum(1))
    exact = float(np.abs(q).max(initial=0)) * float(np.abs(c).max(initial=0)) * q.shape[1] < 2**53
    square = int(unit) ** 2
    slack = 1e-9 * np.outer(qn, cn[::STEP]) + 1 / square
    best: list[list[tuple[int, int]]] = [[] for _ in qi]
    floor = np.full(len(qi), -np.inf) if floors is None else floors.copy()
    live = np.arange(len(qi))
    for step, at in enumerate(range(0, len(ci), STEP)):
        s = slice(at, at + STEP)
        live = live[qn[live] * cn[at] + slack[live, step] >= floor[live]]
        if not len(live):
            break
        bound = qr[live, :head] @ cr[s, :head].T + np.outer(qt[live], ct[s]) + slack[live, step, None]
        for row, i in enumerate(live):
            may = np.flatnonzero(bound[row] >= floor[i])
            if not len(may):
                continue
            cand, ids = c[s][may], ci[s][may]
            own = ids != qi[i]
            cand, ids = cand[own], ids[own]
            if exact:
                score = (cand @ q[i]).astype(np.int64)
                if len(ids) > k:
                    keep = score >= np.partition(score, -k)[-k]
                    ids, score = ids[keep], score[keep]
                new = [(-x, y) for x, y in zip(score.tolist(), ids.tolist(), strict=True)]
            else:
                own_q = [int(x) for x in q[i]]
                new = [(-sum(int(x) * y for x, y in zip(v, own_q, strict=True)), y) for v, y in zip(cand, ids.tolist(), strict=True)]
            best[i] = sorted([*best[i], *new])[:k]
            if len(best[i]) == k:
                floor[i] = max(floor[i], -best[i][-1][0] / square)
    return [(int(qi[i]), y, -x) for i in range(len(qi)) for x, y in best[i]]


def top_k(vectors: DataFrame, is_query, k: int = 10, id_col: str = "vec_id", vec_col: str = "embedding", scale: int = SCALE) -> DataFrame:
    """query_id, rank (from 1), vec_id, score: the k largest integer inner products of each query with all other ids.

    ``is_query`` is a condition on ``vec_id``. Ties go to the smaller vec_id; a query with fewer than k
    candidates gets all of them. Null vectors, vectors with null or non-finite components and null ids take no
    part; shorter vectors count as padded with zeros. Repeated rows of an id and a vector count once. Ranks go
    by exact products of any size; a score beyond the range of a long is given as the nearest long. An empty
    table gives an empty result; other columns are not read.

    Vectors are dealt by range into strips, the longest first, and strips are searched in rounds that double:
    the longest strip, the next two, the next four. A round knows the k-th scores so far, and a strip meets only
    those blocks of queries of which one can still reach its k-th score with the longest vector of the strip.
    """
    rows = integer_vectors(vectors, id_col, vec_col, scale).distinct()
    most = F.array_max(F.transform("v", lambda c: F.abs(c)))
    rows = rows.withColumn("most", F.coalesce(most, F.lit(0.0)))
    # lengths over the largest component of a vector: squares of large ones would not be finite
    norm = F.when(F.col("most") > 0, F.col("most") * F.sqrt(F.aggregate("v", F.lit(0.0), lambda a, c: a + (c / F.col("most")) * (c / F.col("most"))))).otherwise(0.0)
    rows = materialize(rows.withColumn("norm", norm), "topk-vectors")
    n, d, n_q, top = rows.agg(F.count(F.lit(1)), F.max(F.size("v")), F.count(F.when(is_query, 1)), F.max("most")).first()
    d, unit = max(1, d or 1), float(2.0 ** np.ceil(np.log2(max(1.0, top or 1.0))))
    wide = d * 4 * int(unit) ** 2 >= LONG
    rotation = _rotation(rows, d, unit)
    strips, n_strips = _strips(rows, d, n)
    strips = materialize(strips, "topk-strips")
    blocks = rows.filter(is_query).repartition(max(1, -(-n_q // BLOCK)), "vec_id").sortWithinPartitions("vec_id")
    blocks = materialize(_packed(blocks, d, BLOCK).select(F.concat_ws(".", "part", "no").alias("block"), "ids", "vecs"), "topk-blocks")
    size = -(-(2 * int(unit) ** 2 * d).bit_length() // 8) + 1

    def run(t: pa.Table) -> pa.Table:
        found = []
        for r in t.to_pylist():
            q, c = (np.frombuffer(r[x], np.float64).reshape(-1, d) for x in ("q_vecs", "vecs"))
            qi = np.frombuffer(r["q_ids"], np.int64)
            known = dict(r["floors"] or [])
            floors = np.array([known.get(int(i), -np.inf) for i in qi])
            found += [(r["block"], *f) for f in search_strip(qi, q, np.frombuffer(r["ids"], np.int64), c, rotation, k, floors, unit)]
        score = [f[3] for f in found]
        # bytes that sort as the numbers do, for products of any size
        key = [(s + (1 << (8 * size - 1))).to_bytes(size, "big") for s in score] if wide else [b""] * len(score)
        clipped = [min(max(s, -LONG), LONG - 1) for s in score]
        share = [s / int(unit) ** 2 for s in score]
        return pa.table([pa.array([f[0] for f in found], pa.string()), pa.array([f[1] for f in found], pa.int64()), pa.array([f[2] for f in found], pa.int64()), pa.array(clipped, pa.int64()), pa.array(key, pa.binary()), pa.array(share, pa.float64())], names=["block", "query_id", "vec_id", "score", "key", "share"])

    order = Window.partitionBy("query_id").orderBy(F.desc("key"), F.desc("score"), "vec_id")
    best, low, high = None, 0, 1
    while low < n_strips or best is None:
        asked = blocks.select("block")
        if best is not None:
            kth = best.filter(F.col("rank") == k).select("block", "query_id", "share")
            lengths = rows.filter(is_query).groupBy(F.col("vec_id").alias("query_id")).agg(F.max("norm").alias("norm"), F.count(F.lit(1)).alias("copies"))
            # what the longest vector of a strip must have, for one query of the block at least
            need = lengths.join(kth, "query_id").withColumn("need", F.when((F.col("norm") > 0) & (F.col("copies") == 1), F.col("share") / (F.col("norm") / unit) * unit * (1 - 1e-9) - 1).otherwise(-1.0))
            need = need.groupBy("block").agg(F.count(F.lit(1)).alias("done"), F.min("need").alias("need"), F.collect_list(F.struct("query_id", "share")).alias("floors"))
            whole = blocks.select("block", (F.octet_length("ids") / 8).cast("long").alias("queries"))
            asked = whole.join(need, "block", "left").select("block", F.when(F.col("done") == F.col("queries"), F.col("need")).otherwise(-1.0).alias("need"), F.map_from_entries(F.coalesce("floors", F.array().cast("array<struct<query_id:bigint,share:double>>"))).alias("floors"))
        else:
            asked = asked.select("block", F.lit(-1.0).alias("need"), F.lit(None).cast("map<bigint,double>").alias("floors"))
        pairs = asked.withColumn("strip", F.explode(F.sequence(F.lit(low).cast("long"), F.lit(max(low, min(high, n_strips) - 1)).cast("long"))))
        pairs = pairs.join(strips.select("strip", "longest"), "strip").filter("longest >= need")
        met = pairs.select("block", "strip", "floors").join(strips.select("strip", "ids", "vecs"), "strip").join(blocks.select("block", F.col("ids").alias("q_ids"), F.col("vecs").alias("q_vecs")), "block")
        found = met.groupBy("block", "strip").applyInArrow(run, "block string, query_id long, vec_id long, score long, key binary, share double")
        both = found if best is None else best.drop("rank").unionByName(found)
        ranked = both.dropDuplicates(["block", "query_id", "vec_id", "key", "score"]).withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k)
        old, best = best, materialize(ranked, "topk-best")
        if old is not None:
            discard(old)
        low, high = high, 2 * high + 1
    return best.select("query_id", F.col("rank").cast("int"), "vec_id", "score")
