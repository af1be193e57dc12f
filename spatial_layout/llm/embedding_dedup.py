"""Near-duplicate vectors: spherical k-means cells, blocked cosine products, one representative per group.

Equal vectors are one weighted vector. Centroids are fitted on a bounded sample (SAMPLE rows by
hash order); every vector is then indexed in its nearest cell. Cells that lie together form groups
of at most BLOCK vectors (a larger cell has several), and a pair of groups is one task. With i its
own cell, a vector goes to the pairs of its group with every group that has a cell j with
(x c_i - x c_j) / |c_i - c_j| <= sin(acos(t)): a partner of cosine t or more over the border to j is
at an angle of acos(t) at most, so no link is lost, however the vectors are spread. A smaller margin
(a share of that width) visits less and may lose links. Vectors without cluster structure visit
nearly all groups, so copies and comparisons then grow with the square of their number.
In a pair, products in single precision, with room for their rounding, choose rows and columns, and
double precision decides. It returns a count for each vector and a spanning set of its links, never
the pairs.

Defined cases: vectors that are null, empty, zero or hold null or non-finite parts link with
nothing; vectors of different length don't link; a null vec_id gets a null component and isn't kept; repeated
rows are rows of their own; other columns are ignored.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import connected_components, cut

SAMPLE = 20_000
CELL = 512
MAX_CELLS = 4096
BLOCK = 8192
#: Groups that a table has at least, of 512 vectors or more, so that pairs of groups are many tasks.
GROUPS = 8
#: Rows of a pair that are compared at a time.
ROWS = 1024


def unit_rows(flat: bytes, length: int) -> np.ndarray:
    x = np.frombuffer(flat, np.float64).reshape(-1, length)
    x = x / np.abs(x).max(1, keepdims=True)
    return x / np.sqrt((x * x).sum(1, keepdims=True))


def spherical_kmeans(x: np.ndarray, k: int, rounds: int = 8, seed: int = 42) -> np.ndarray:
    """k unit centroids of unit rows; a cell that runs empty is set on the row that fits worst."""
    k = max(1, min(k, len(x)))
    c = x[np.random.default_rng(seed).choice(len(x), k, replace=False)].copy()
    for _ in range(rounds if k > 1 else 0):
        best, fit = np.empty(len(x), np.int64), np.empty(len(x))
        for at in range(0, len(x), 4096):
            dots = x[at : at + 4096] @ c.T
            best[at : at + 4096], fit[at : at + 4096] = dots.argmax(1), dots.max(1)
        total = np.zeros_like(c)
        np.add.at(total, best, x)
        size = np.sqrt((total * total).sum(1))
        poor = np.flatnonzero(size == 0)
        total[poor] = x[np.argsort(fit)[: len(poor)]]
        size[poor] = 1.0
        c = total / size[:, None]
    return c


def grouped(c: np.ndarray, n: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray]:
    """First group and number of groups of each cell; cells join the group of the nearest cell before them up to `most` vectors."""
    first, parts = np.zeros(len(c), np.int64), np.maximum(1, -(-n // most))
    left, cell, at, filled = np.ones(len(c), bool), 0, 0, 0
    for _ in range(len(c)):
        left[cell] = False
        if filled and filled + n[cell] > most:
            at, filled = at + 1, 0
        first[cell] = at
        filled += int(n[cell])
        if parts[cell] > 1:
            at, filled = at + int(parts[cell]), 0
        cell = int(np.where(left, c @ c[cell], -np.inf).argmax())
    return first, parts


def near_duplicate_vectors(vectors: DataFrame, threshold: float = 0.9, margin: float = 1.0) -> DataFrame:
    """vec_id, n_links, component_id, kept: links between vectors with cosine of threshold or more."""
    spark = vectors.sparkSession
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("embedding"))

    def keyed(batches):
        for batch in batches:
            sid, flat = [], []
            for v in batch.column(1):
                x = v.values.to_numpy(zero_copy_only=False).astype(np.float64) + 0.0 if v.is_valid and len(v.values) else np.zeros(1)
                good = bool(np.isfinite(x).all() and x.any())
                flat.append(x.tobytes() if good else None)
                sid.append(xxhash.xxh3_64_intdigest(flat[-1]) - 2**63 if good else None)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sid, pa.int64()), pa.array(flat, pa.binary())], ["vec_id", "sid", "flat"])

    keys = rows.mapInArrow(keyed, "vec_id long, sid long, flat binary")
    distinct = keys.where("sid is not null").groupBy("sid").agg(F.first("flat").alias("flat"), F.count("*").alias("w"), F.min("vec_id").alias("first_id"))
    distinct = cut(distinct.withColumn("dim", (F.octet_length("flat") / 8).cast("int")), "vectors")
    total = distinct.count()
    sample = distinct.orderBy(F.xxhash64("sid"), "sid").limit(SAMPLE).select("dim", "flat").toPandas()
    centres = {}
    for dim, own in sample.groupby("dim"):
        x = unit_rows(b"".join(own.flat), int(dim))
        centres[int(dim)] = spherical_kmeans(x, min(MAX_CELLS, math.ceil(total * len(own) / len(sample) / CELL)))
    held = spark.sparkContext.broadcast(centres)
    sine = math.sqrt(1 - threshold * threshold)

    def assigned(batches):
        centres = held.value
        for batch in batches:
            dims, flat, cell = batch.column(2).to_numpy(), batch.column(1).to_pylist(), np.zeros(batch.num_rows, np.int32)
            for dim in np.unique(dims):
                at = np.flatnonzero(dims == dim)
                if int(dim) in centres:
                    cell[at] = (unit_rows(b"".join(flat[i] for i in at), int(dim)) @ centres[int(dim)].T).argmax(1)
            yield pa.RecordBatch.from_arrays([batch.column(2), pa.array(cell), batch.column(0), batch.column(3), batch.column(1)], ["dim", "cell", "sid", "w", "flat"])

    homes = cut(distinct.select("sid", "flat", "dim", "w").mapInArrow(assigned, "dim int, cell int, sid long, w long, flat binary"), "cells")
    groups = {}
    size = homes.groupBy("dim", "cell").agg(F.count("*").alias("n")).toPandas()  # at most MAX_CELLS rows for each length
    for dim, own in size.groupby("dim"):
        c = centres.get(int(dim), np.eye(1, int(dim)))
        n = np.zeros(len(c), np.int64)
        n[own.cell.to_numpy()] = own.n.to_numpy()
        groups[int(dim)] = grouped(c, n, min(BLOCK, max(512, -(-int(n.sum()) // GROUPS))))
    dealt = spark.sparkContext.broadcast(groups)

    def visiting(batches):
        centres, groups = held.value, dealt.value
        for batch in batches:
            dims, cells, sid, w = (batch.column(i).to_numpy() for i in range(4))
            flat = batch.column(4).to_pylist()
            for dim in np.unique(dims):
                at = np.flatnonzero(dims == dim)
                c = centres.get(int(dim), np.eye(1, int(dim)))
                apart = np.sqrt(np.maximum(2 - 2 * c @ c.T, 1e-18))
                first, parts = groups[int(dim)]
                order = np.argsort(first, kind="stable")
                _, start = np.unique(first[order], return_index=True)
                times = parts[order][start]
                step = max(16, min(1024, 16384 // int(times.sum())))
                for lo in range(0, len(at), step):
                    part = at[lo : lo + step]
                    own, row = cells[part], np.arange(len(part))
                    dots = unit_rows(b"".join(flat[i] for i in part), int(dim)) @ c.T
                    near = (dots[row, own][:, None] - dots) <= (margin * sine + 1e-9) * apart[own]
                    near[row, own] = True
                    r, other = np.nonzero(np.repeat(np.logical_or.reduceat(near[:, order], start, axis=1), times, axis=1))
                    mine = (first[own] + sid[part] % parts[own])[r]
                    i = part[r]
                    yield pa.RecordBatch.from_arrays(
                        [
                            pa.array(np.full(len(i), dim, np.int32)), pa.array(np.minimum(mine, other).astype(np.int32)), pa.array(np.maximum(mine, other).astype(np.int32)),
                            pa.array(other < mine), pa.array(sid[i]), pa.array(w[i]), pa.array([flat[j] for j in i], pa.binary()),
                        ],
                        ["dim", "a", "b", "base", "sid", "w", "flat"],
                    )

    pairs = homes.mapInArrow(visiting, "dim int, a int, b int, base boolean, sid long, w long, flat binary")

    def compared(block: pa.Table) -> pa.Table:
        dim, base, same = block.column("dim")[0].as_py(), block.column("base").to_numpy(), block.column("a")[0] == block.column("b")[0]
        x = unit_rows(b"".join(block.column("flat").to_pylist()), dim)
        sid, w = block.column("sid").to_numpy(), block.column("w").to_numpy()
        y, ys, yw, x, xs, xw = (x, sid, w, x, sid, w) if same else (x[base], sid[base], w[base], x[~base], sid[~base], w[~base])
        count, back, out = np.zeros(len(xs), np.int64), np.zeros(len(ys), np.int64), []
        x4, y4, least = x.astype(np.float32), y.astype(np.float32), np.float32(threshold - (dim + 8) * 2.0**-23 - 1e-6)
        none = np.iinfo(np.int64).max
        for lo in range(0, len(xs) if len(ys) else 0, ROWS):
            maybe = x4[lo : lo + ROWS] @ y4.T >= least
            own = np.arange(len(maybe))
            if same:
                maybe[own, lo + own] = True
            r, c = np.flatnonzero(maybe.any(1)), np.flatnonzero(maybe.any(0))
            near = x[lo + r] @ y[c].T >= threshold
            if same:
                near[own, np.searchsorted(c, lo + own)] = True
            count[lo + r] += near @ yw[c]
            if not same:
                back[c] += xw[lo + r] @ near
            linked = near.sum(1) > int(same)
            r, near = lo + r[linked], near[linked]
            used = near.any(0)
            c, near = c[used], near[:, used]
            if not len(r):
                continue
            own_x, own_y = xs[r], ys[c]
            while True:
                a = np.minimum(own_x, np.where(near, own_y[None, :], none).min(1))
                b = np.minimum(own_y, np.where(near, a[:, None], none).min(0))
                if (a == own_x).all() and (b == own_y).all():
                    break
                own_x, own_y = a, b
            out += [(xs[r], own_x), (ys[c], own_y)]
        nodes = [(xs, count, xs)] + ([] if same else [(ys, back, ys)]) + [(s, np.zeros(len(s), np.int64), low) for s, low in out]
        return pa.table({k: np.concatenate([part[i] for part in nodes]) for i, k in enumerate(("sid", "n", "low"))})

    seen = cut(pairs.groupBy("dim", "a", "b").applyInArrow(compared, "sid long, n long, low long"), "compared")
    part = connected_components(seen.where("sid <> low").select(F.col("sid").alias("a"), F.col("low").alias("b")))
    count = seen.groupBy("sid").agg(F.sum("n").alias("n"))
    node = distinct.select("sid", "first_id").join(part.withColumnRenamed("node", "sid"), "sid", "left").withColumn("part", F.coalesce("component", "sid"))
    lowest = node.groupBy("part").agg(F.min("first_id").alias("component_id"))
    node = node.join(lowest, "part").join(count, "sid").select("sid", (F.col("n") - 1).alias("n_links"), "component_id")
    component = F.when(F.col("vec_id").isNotNull(), F.coalesce("component_id", "vec_id"))
    return keys.select("vec_id", "sid").join(node, "sid", "left").select(
        "vec_id",
        F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"),
        component.alias("component_id"),
        F.coalesce(F.col("vec_id") == component, F.lit(False)).alias("kept"),
    )
