"""Near-duplicate vectors: spherical k-means cells and blocked cosine products.

Cells only prune: a vector also visits every cell in which a vector within the threshold could live, by
the distance to the plane between the two centroids, so no link is lost whatever the clustering.
Cells that are still crowded are cut again by centroids of their own, found by Spark, until none is left or
a cut no longer helps, so their size does not grow with the table.
Products are made block by block; a block gives each of its rows a count and one link to its
component there, never the pairs.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearkeys import scratch
from nearkeys.operators.components import connected_components

#: Bounds of what the driver fits on; every vector is assigned and compared, whatever they are.
SAMPLE_VECTORS = 20_000
MAX_CENTROIDS = 4_096
CELL_ROWS = 1_024
BLOCK_ROWS = 512
#: A cell with more than so many times ``CELL_ROWS`` rows is cut again, into at most ``SUB_CELLS``, if a row then
#: visits at most ``MOST_VISITS`` of them and a quarter of them on average: in a dense crowd it would visit all.
CROWDED, SUB_CELLS, LEVELS = 4, 256, 4
MOST_VISITS, DEALT_ROWS = 8, 8_192
CELLS = "label string, dim int, cell long, home boolean, rep long, n long, vector array<double>"


def spherical_kmeans(x: np.ndarray, k: int, *, rounds: int = 12, seed: int = 7) -> np.ndarray:
    """Unit centroids of unit rows; an empty cell is dropped."""
    rng = np.random.default_rng(seed)
    c = x[rng.choice(len(x), min(k, len(x)), replace=False)]
    for _ in range(rounds):
        own = (x @ c.T).argmax(axis=1)
        total = np.zeros((len(c), x.shape[1]))
        np.add.at(total, own, x)
        norm = np.linalg.norm(total, axis=1)
        c = total[norm > 1e-9] / norm[norm > 1e-9, None]
    return c


def _matrix(column: pa.Array) -> np.ndarray:
    """Rows of equal length as doubles."""
    if not len(column):
        return np.zeros((0, 0))
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(column), -1)


def _unit(x: np.ndarray) -> np.ndarray:
    x = x / np.abs(x).max(axis=1, keepdims=True) if x.size else x
    return x / np.linalg.norm(x, axis=1, keepdims=True) if x.size else x


def _fit(classes: DataFrame) -> dict[tuple[str, int], np.ndarray]:
    """Centroids of each (label, length) with more than one cell's rows, from a bounded sample."""
    big = classes.groupBy("label", "dim").count().filter(F.col("count") > CELL_ROWS).orderBy(F.desc("count"), "label", "dim").limit(MAX_CENTROIDS // 2).collect()
    if not big:
        return {}
    total = sum(r["count"] for r in big)
    keys = classes.sparkSession.createDataFrame([(r["label"], r["dim"]) for r in big], "label string, dim int")
    sample = classes.join(F.broadcast(keys), ["label", "dim"]).orderBy(F.xxhash64("rep"), "rep").limit(SAMPLE_VECTORS).select("label", "dim", "vector").toArrow()
    label, dim = np.array(sample.column("label").to_pylist(), dtype=object), np.array(sample.column("dim").to_pylist())
    column, out = sample.column("vector").combine_chunks(), {}
    for r in big:
        rows = np.flatnonzero((label == r["label"]) & (dim == r["dim"]))
        k = min(math.ceil(r["count"] / CELL_ROWS), max(1, MAX_CENTROIDS * r["count"] // total), len(rows) // 8)
        if k > 1:
            out[r["label"], r["dim"]] = spherical_kmeans(_unit(_matrix(column.take(pa.array(rows)))), k)
    return out


def _visits(x: np.ndarray, c: np.ndarray, chord: float) -> tuple[np.ndarray, np.ndarray]:
    """Nearest centroid of each row, and the cells that may hold a vector within ``chord`` of it (its own included)."""
    dots = x @ c.T
    own = dots.argmax(axis=1)
    gap = dots[np.arange(len(x)), own][:, None] - dots
    far = np.linalg.norm(c[own][:, None, :] - c[None], axis=2) if len(x) * c.size < 2e7 else np.sqrt(np.maximum(0, 2 - 2 * (c @ c.T)))[own]
    visit = gap <= chord * far + 1e-9
    visit[np.arange(len(x)), own] = True
    return own, visit


def _cells(classes: DataFrame, centroids: dict, threshold: float) -> DataFrame:
    """Home cell of each class, and the later cells it visits: (label, dim, cell, home, rep, n, vector)."""
    share = classes.sparkSession.sparkContext.broadcast(centroids)
    chord = math.sqrt(max(0.0, 2 - 2 * threshold))

    def run(batches):
        centroids = share.value
        for batch in batches:
            labels, dims = batch.column("label").to_pylist(), batch.column("dim").to_pylist()
            groups: dict = {}
            for i, key in enumerate(zip(labels, dims)):
                groups.setdefault(key, []).append(i)
            take, cell, home = [], [], []
            for key, rows in groups.items():
                c = centroids.get(key)
                if c is None:
                    take += rows
                    cell += [0] * len(rows)
                    home += [True] * len(rows)
                    continue
                x = _unit(_matrix(batch.column("vector").take(pa.array(rows))))
                own, visit = _visits(x, c, chord)
                visit &= np.arange(len(c)) >= own[:, None]
                r, k = np.nonzero(visit)
                take += np.array(rows)[r].tolist()
                cell += k.tolist()
                home += (k == own[r]).tolist()
            picked = batch.take(pa.array(take, pa.int64()))
            yield pa.RecordBatch.from_arrays([picked.column("label"), picked.column("dim"), pa.array(cell, pa.int64()), pa.array(home, pa.bool_()), picked.column("rep"), picked.column("n"), picked.column("vector")], ["label", "dim", "cell", "home", "rep", "n", "vector"])

    return classes.select("label", "dim", "rep", "n", "vector").mapInArrow(run, CELLS)


def _cut_crowded(cells: DataFrame, threshold: float) -> DataFrame | None:
    """``cells`` with its crowded ones cut again, by centroids that each finds on a bounded sample of its rows; ``None``
    if there are none that a cut would help.

    A row at home in a cell has its home in one part of it and visits later parts; a row that visits the cell
    visits all parts where it may have neighbours.  So a pair still meets in exactly one part.
    """
    key, chord = ["label", "dim", "cell"], math.sqrt(max(0.0, 2 - 2 * threshold))
    size = cells.groupBy(*key).agg(F.count_if("home").alias("rows"), F.count("*").alias("all")).filter(F.col("rows") > CROWDED * CELL_ROWS)
    size = scratch.table(size.select(*key, "rows", F.ceil(F.col("all") / DEALT_ROWS).cast("int").alias("parts")), "crowded")
    if size.isEmpty():
        return None
    most = 8 * SUB_CELLS  # rows of a cell that its centroids are found on, about
    sample = cells.filter("home").join(size, key).filter(F.pmod(F.xxhash64("rep"), F.col("rows")) < most).select(*key, "rows", "rep", "vector")

    def centre(table: pa.Table) -> pa.Table:
        order = table.sort_by("rep").combine_chunks()
        k = max(2, min(SUB_CELLS, math.ceil(order.column("rows")[0].as_py() / CELL_ROWS)))
        x = _unit(_matrix(order.column("vector").combine_chunks()))
        c = spherical_kmeans(x, k)
        visits = _visits(x, c, chord)[1].sum() / len(x)
        good = 1 if len(c) > 1 and visits <= min(MOST_VISITS, len(c) / 4) else 0
        return pa.table({name: order.column(name)[:good] for name in key} | {"centroids": pa.array([c.ravel()][:good], pa.list_(pa.float64()))})

    centred = scratch.table(sample.groupBy(*key).applyInArrow(centre, "label string, dim int, cell long, centroids array<double>"), "centroids")
    if centred.isEmpty():
        return None
    size = size.join(centred.select(*key), key)
    dealt = cells.join(size.select(*key, "parts"), key).withColumn("part", F.expr("cast(pmod(xxhash64(rep, home), parts) as int)"))
    rows = dealt.select(*key, "part", F.lit(1).alias("role"), "home", "rep", "n", "vector")
    heads = centred.join(size.select(*key, "parts"), key).withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    heads = heads.select(*key, "part", F.lit(0).alias("role"), F.lit(False).alias("home"), F.lit(0).cast("long").alias("rep"), F.lit(0).cast("long").alias("n"), F.col("centroids").alias("vector"))
    both = heads.union(rows).repartition(*key, "part").sortWithinPartitions(*key, "part", "role", "rep")

    def run(batches):
        now, c = None, None
        for batch in batches:
            groups = list(zip(*(batch.column(name).to_pylist() for name in (*key, "part"))))
            role, vector = batch.column("role").to_pylist(), batch.column("vector")
            start = 0
            while start < len(groups):
                if role[start] == 0:
                    now = groups[start]
                    c = vector[start].values.to_numpy(zero_copy_only=False).reshape(-1, now[1])
                    start += 1
                    continue
                stop = start + 1
                while stop < len(groups) and stop - start < 1024 and role[stop] and groups[stop] == now:
                    stop += 1
                part = batch.slice(start, stop - start)
                own, visit = _visits(_unit(_matrix(part.column("vector"))), c, chord)
                home = part.column("home").to_numpy(zero_copy_only=False)
                visit &= ~home[:, None] | (np.arange(len(c)) >= own[:, None])
                r, k = np.nonzero(visit)
                taken = part.take(pa.array(r))
                cell = (taken.column("cell").to_numpy() + 1) * 4096 + k
                yield pa.RecordBatch.from_arrays(
                    [taken.column("label"), taken.column("dim"), pa.array(cell, pa.int64()), pa.array(home[r] & (k == own[r])), *(taken.column(name) for name in ("rep", "n", "vector"))],
                    ["label", "dim", "cell", "home", "rep", "n", "vector"],
                )
                start = stop

    kept = cells.join(size.select(*key), key, "left_anti").select("label", "dim", "cell", "home", "rep", "n", "vector")
    out = scratch.table(both.mapInArrow(run, CELLS).union(kept), "cells")
    scratch.drop(centred)
    return out


def _blocks(cells: DataFrame) -> DataFrame:
    """Rows dealt to block pairs: home x home (a <= b) and home x visitors."""
    key = ["label", "dim", "cell"]
    blocked = cells.withColumn("h", F.pmod(F.xxhash64("rep", "home"), F.lit(1 << 30)))
    size = cells.groupBy(*key).agg(
        F.ceil(F.count_if("home") / BLOCK_ROWS).cast("int").alias("nh"), F.ceil(F.count_if(~F.col("home")) / BLOCK_ROWS).cast("int").alias("nv")
    )
    rows = blocked.join(size, key).filter("nh > 0")
    rows = rows.withColumn("b", F.expr("cast(h % if(home, nh, nv) as int)"))
    home = F.expr("""concat(
        transform(sequence(0, nh - 1), j -> struct(0 as kind, least(b, j) as i, greatest(b, j) as j, if(b <= j, 0, 1) as side)),
        if(nv > 0, transform(sequence(0, greatest(nv, 1) - 1), j -> struct(1 as kind, b as i, j as j, 0 as side)), array()))""")
    visit = F.expr("transform(sequence(0, nh - 1), i -> struct(1 as kind, i as i, b as j, 1 as side))")
    rows = rows.withColumn("t", F.explode(F.when(F.col("home"), home).otherwise(visit)))
    return rows.select(*key, "t.kind", "t.i", "t.j", "t.side", "rep", "n", "vector")


def _products(blocks: DataFrame, threshold: float) -> DataFrame:
    """Per block and row: weight of its links there and the least id of its component there."""
    key = ["label", "dim", "cell", "kind", "i", "j"]
    rows = blocks.repartition(*key).sortWithinPartitions(*key, "side", "rep")

    def solve(part: list[tuple]) -> pa.RecordBatch:
        side, rep, n = (np.concatenate([p[k] for p in part]) for k in (0, 1, 2))
        x = _unit(np.concatenate([p[3] for p in part]))
        a = np.flatnonzero(side == 0)
        b = np.flatnonzero(side == 1) if (side == 1).any() else a
        alone = b is a
        if not alone or len(a) > 1:
            link = x[a] @ x[b].T >= threshold
        else:
            link = np.zeros((len(a), len(b)), bool)
        if alone:
            np.fill_diagonal(link, False)
        weight, label = np.zeros(len(rep), np.int64), rep.copy()
        weight[a] += link @ n[b]
        if not alone:
            weight[b] += link.T @ n[a]
        ia, ib = np.flatnonzero(link.any(axis=1)), np.flatnonzero(link.any(axis=0))
        sub = link[np.ix_(ia, ib)]
        top = np.iinfo(np.int64).max
        while len(ia):
            before = label.copy()
            label[a[ia]] = np.minimum(label[a[ia]], np.where(sub, label[b[ib]], top).min(axis=1))
            label[b[ib]] = np.minimum(label[b[ib]], np.where(sub, label[a[ia]][:, None], top).min(axis=0))
            if (before == label).all():
                break
        some = weight > 0
        return pa.RecordBatch.from_arrays([pa.array(rep[some]), pa.array(weight[some]), pa.array(label[some])], ["rep", "weight", "label"])

    def run(batches):
        now, part = None, []
        for batch in batches:
            keys = list(zip(*(batch.column(c).to_pylist() for c in key)))
            start = 0
            for i in range(1, len(keys) + 1):
                if i == len(keys) or keys[i] != keys[start]:
                    if keys[start] != now:
                        if part:
                            yield solve(part)
                        now, part = keys[start], []
                    piece = batch.slice(start, i - start)
                    part.append((*(piece.column(c).to_numpy() for c in ("side", "rep", "n")), _matrix(piece.column("vector"))))
                    start = i
        if part:
            yield solve(part)

    return rows.mapInArrow(run, "rep long, weight long, label long")


def near_duplicate_vectors(
    vectors: DataFrame, *, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label", threshold: float = 0.93
) -> DataFrame:
    """``(vec_id, n_links, component_id, kept)`` per row: all pairs of one label with cosine >= threshold.

    Vectors are compared in double precision, only where labels are equal and not null and lengths are
    equal.  A null vector, one with null or non-finite components, a zero vector, and a row with a null id
    link with nothing.  Equal vectors (ties) link; each repeated row counts as a vector of its own, while
    the component is that of the id.  An empty table gives an empty result; other columns are not read,
    whatever their names.
    """
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).cast("array<double>").alias("vector"), F.col(label_col).cast("string").alias("label"))
    fine = F.coalesce(
        F.col("vec_id").isNotNull() & F.col("label").isNotNull() & (F.size("vector") > 0)
        & ~F.exists("vector", lambda v: v.isNull() | F.isnan(v) | (F.abs(v) == float("inf"))) & F.exists("vector", lambda v: v != 0),
        F.lit(False),
    )
    rows = rows.withColumn("vector", F.when(fine, F.transform("vector", lambda v: v + F.lit(0.0))))
    good = rows.filter("vector is not null").withColumn("dim", F.size("vector"))
    classes = scratch.table(good.groupBy("label", "dim", "vector").agg(F.min("vec_id").alias("rep"), F.count("*").alias("n")), "classes")
    cells = scratch.table(_cells(classes, _fit(classes), threshold), "cells")
    for _ in range(LEVELS):
        finer = _cut_crowded(cells, threshold)
        if finer is None:
            break
        scratch.drop(cells)
        cells = finer
    found = scratch.table(_products(_blocks(cells), threshold), "products")
    scratch.drop(cells)
    comp = connected_components(found.select(F.col("rep").alias("a"), F.col("label").alias("b")))
    weight = found.groupBy("rep").agg(F.sum("weight").alias("weight"))
    per = classes.join(weight, "rep", "left").join(comp.withColumnRenamed("id", "rep"), "rep", "left")
    per = per.select("label", "dim", "vector", (F.coalesce("weight", F.lit(0)) + F.col("n") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component_id"))
    out = rows.withColumn("dim", F.size("vector")).join(per, ["label", "dim", "vector"], "left")
    own = F.coalesce("component_id", "vec_id")
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), own.alias("component_id"), (F.col("vec_id") == own).alias("kept"))
