"""Embedding near-dedup: spherical k-means cells, blocked cosine products inside them, one vector kept per group.

Exact for the threshold: unit vectors with cosine >= t lie at most r = sqrt(2 - 2 t) apart, so a vector whose distance
to the plane between its own cell and another one is at most r visits that other cell too, and every link is found in
the home cell of either end. Identical vectors of a label are one node with a weight. A cell above `block` vectors is
dealt out as pairs of blocks; a task returns, for its vectors, counts of links and the smallest id of their group inside
the task, never pairs. The centroids are fitted on bounded samples: first SAMPLE vectors for MAX_CELLS cells at most, which
also bounds their broadcast; then each cell that is still large is divided by centroids of its own, which only its vectors
meet, again and again until cells are small. A cell whose vectors would each visit several of the parts is as dense as the
links reach, and stays whole. Every vector is assigned and compared.

Defined results: a vector that is null, empty, zero, or holds a null or non-finite component, or whose label is null,
links with nothing and is kept; vectors of unlike length don't link; each row is a vector of its own, so rows that share a
vec_id are linked by their vectors only and count one by one; a row without vec_id gets no links and no component. Vectors
are scaled by their largest component before their norm is taken. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from oblink.llm.components import components
from oblink.llm.shared import drop_stored, stored
from oblink.llm.words import mix

SAMPLE, MAX_CELLS, CELL, BLOCK = 20_000, 4096, 1500, 4096
FAN, CHUNK, ROUNDS, MOST_VISITS = 64, 50_000, 8, 3.0  # of dividing large cells
SLACK = 1e-6  # of the visiting rule, against rounding


def spherical_kmeans(x: np.ndarray, k: int, rounds: int = 10, seed: int = 7) -> np.ndarray:
    """k unit centroids of unit rows x; the first ones are spread out by farthest-first choice."""
    rng = np.random.default_rng(seed)
    chosen = [int(rng.integers(len(x)))]
    near = x @ x[chosen[0]]
    while len(chosen) < min(k, len(x)):
        chosen.append(int(np.argmin(near)))
        near = np.maximum(near, x @ x[chosen[-1]])
    c = x[chosen]
    for _ in range(rounds):
        own = np.argmax(x @ c.T, axis=1)
        total = np.zeros_like(c)
        np.add.at(total, own, x)
        norm = np.linalg.norm(total, axis=1, keepdims=True)
        c = np.where(norm > 1e-12, total / np.maximum(norm, 1e-12), c)
    return c


def visits(x: np.ndarray, c: np.ndarray, threshold: float) -> tuple[np.ndarray, np.ndarray]:
    """Home cell of each unit row, and a mask of the other cells that it visits."""
    near = x @ c.T
    home = np.argmax(near, axis=1)
    apart = np.sqrt(np.maximum(2 - 2 * (c @ c.T), 0))[home]
    other = (near[np.arange(len(x)), home][:, None] - near) <= np.sqrt(2 - 2 * threshold) * apart + SLACK
    other[np.arange(len(x)), home] = False
    return home, other


def _unit(column: pa.Array, dim: int) -> np.ndarray:
    x = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(-1, dim)
    x /= np.abs(x).max(axis=1, keepdims=True)  # squares of very large or small components are beyond a double
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def linked_groups(ids_l: np.ndarray, ids_r: np.ndarray, hit: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Smallest id of the group of each left and right node; hit: the links between left and right."""
    big = np.iinfo(np.int64).max
    left, right = ids_l.copy(), ids_r.copy()
    while True:
        new_right = np.minimum(right, np.where(hit, left[:, None], big).min(axis=0))
        new_left = np.minimum(left, np.where(hit, new_right[None, :], big).min(axis=1))
        if (new_left == left).all() and (new_right == right).all():
            return left, right
        left, right = new_left, new_right


PLACED = "label string, dim int, node long, weight long, x array<double>, cell long, home boolean"


def _divided(placed: DataFrame, threshold: float, cell: int) -> DataFrame:
    """PLACED with cells above 4 * cell vectors divided by centroids of their own."""
    key = ["label", "dim", "cell"]

    def centres(of: tuple, group: pa.Table) -> pa.Table:
        x = _unit(group.column("x").combine_chunks(), of[1].as_py())
        c = spherical_kmeans(x, int(min(FAN, max(2, group.column("rows")[0].as_py() // cell))))
        _, other = visits(x, c, threshold)
        return pa.table({"label": [of[0].as_py()], "dim": pa.array([of[1].as_py()], pa.int32()), "cell": [of[2].as_py()], "rows": [group.column("rows")[0].as_py()], "visited": [float(1 + other.sum(axis=1).mean())], "centres": pa.array([c.reshape(-1)], pa.list_(pa.float64()))})

    def assigned(of: tuple, group: pa.Table, own: pa.Table) -> pa.Table:
        dim = of[1].as_py()
        c = np.asarray(own.column("centres").combine_chunks().flatten()).reshape(-1, dim)
        outer = group.column("home").to_numpy()
        home, other = visits(_unit(group.column("x").combine_chunks(), dim), c, threshold)
        far, at = np.nonzero(other)
        row, part = np.concatenate([np.arange(len(home)), far]), np.concatenate([home, at]).astype(np.uint64)
        out = group.select(["label", "dim", "node", "weight", "x"]).take(pa.array(row))
        names = mix(mix(np.full(len(row), np.int64(of[2].as_py())).view(np.uint64)) + part + np.uint64(1)).view(np.int64)
        return out.append_column("cell", pa.array(names)).append_column("home", pa.array(outer[row] & (np.arange(len(row)) < len(home))))

    dense = None
    for depth in range(ROUNDS):
        large = placed.groupBy(*key).agg(F.count("*").alias("rows")).where(F.col("rows") > 4 * cell)
        large = stored(large if dense is None else large.join(dense, key, "left_anti"), "large")
        if large.isEmpty():
            break
        some = placed.join(large, key).where(F.pmod(F.xxhash64("node", F.lit(depth)), F.ceil(F.col("rows") / (FAN * 32))) == 0)
        made = stored(some.groupBy(*key).applyInArrow(centres, "label string, dim int, cell long, rows long, visited double, centres array<double>"), "centres")
        whole = made.where(F.col("visited") > MOST_VISITS).select(*key)
        dense = whole if dense is None else dense.union(whole)
        cut = made.where(F.col("visited") <= MOST_VISITS).withColumn("chunks", F.ceil(F.col("rows") / CHUNK))
        left = placed.join(cut.select(*key, "chunks"), key).withColumn("chunk", F.pmod(F.xxhash64("node"), "chunks"))
        right = stored(cut.withColumn("chunk", F.explode(F.sequence(F.lit(0).cast("long"), F.col("chunks") - 1))), "centres")
        parts = left.groupBy(*key, "chunk").cogroup(right.groupBy(*key, "chunk")).applyInArrow(assigned, PLACED)
        after = stored(placed.join(cut.select(*key), key, "left_anti").select(*placed.columns).union(parts), "placed")
        drop_stored(placed)
        placed = after
    return placed


def near_duplicates(vectors: DataFrame, threshold: float = 0.98, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label", sample: int = SAMPLE, cell: int = CELL, block: int = BLOCK, max_cells: int = MAX_CELLS) -> DataFrame:
    """(vec_id, n_links, component_id, kept) for each row."""
    spark = vectors.sparkSession
    v = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(label_col).cast("string").alias("label"), F.col(vector_col).cast("array<double>").alias("x"))
    finite = F.forall("x", lambda e: e.isNotNull() & ~F.isnan(e) & (F.abs(e) < F.lit(float("inf"))))
    ok = F.col("vec_id").isNotNull() & F.col("label").isNotNull() & F.col("x").isNotNull() & finite & F.exists("x", lambda e: e != 0)
    v = v.select("vec_id", "label", F.size("x").alias("dim"), F.coalesce(ok, F.lit(False)).alias("ok"), F.xxhash64("x").alias("h1"), F.xxhash64(F.reverse("x"), F.lit(1)).alias("h2"), "x")
    v = stored(v, "vectors")
    key = ["label", "dim", "h1", "h2"]
    classes = stored(v.where("ok").groupBy(*key).agg(F.min("vec_id").alias("least_id"), F.count("*").alias("weight"), F.any_value("x").alias("x")).withColumn("node", F.monotonically_increasing_id()), "classes")

    sizes = classes.groupBy("label", "dim").count()
    total = classes.count()
    per_cell = max(cell, -(-total // max_cells))
    large = {(r["label"], r["dim"]): r["count"] for r in sizes.where(F.col("count") >= 2 * per_cell).collect()}  # at most max_cells / 2 rows
    centroids: dict[tuple[str, int], np.ndarray] = {}
    if large:
        step = max(1, -(-total // sample))
        taken: dict[tuple[str, int], list] = {}
        for r in classes.where(F.pmod(F.xxhash64("node", F.lit(5)), F.lit(step)) == 0).select("label", "dim", "x").toLocalIterator():
            if (r[0], r[1]) in large:
                taken.setdefault((r[0], r[1]), []).append(r[2])
        for k, rows in taken.items():
            centroids[k] = spherical_kmeans(_unit(pa.array(rows, pa.list_(pa.float64())), k[1]), max(1, large[k] // per_cell))
    sent = spark.sparkContext.broadcast(centroids)

    def assigned(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            label, dim = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            by: dict[tuple[str, int], list[int]] = {}
            for i, k in enumerate(zip(label, dim, strict=True)):
                by.setdefault(k, []).append(i)
            for k, rows in by.items():
                own = batch.take(pa.array(rows))
                if k not in sent.value:
                    row, cells, home = np.arange(len(rows)), np.zeros(len(rows), np.int64), np.ones(len(rows), bool)
                else:
                    mine, other = visits(_unit(own.column(4), k[1]), sent.value[k], threshold)
                    far, at = np.nonzero(other)
                    row, cells, home = np.concatenate([np.arange(len(rows)), far]), np.concatenate([mine, at]).astype(np.int64), np.arange(len(rows) + len(far)) < len(rows)
                out = own.take(pa.array(row))
                yield pa.RecordBatch.from_arrays([*out.columns, pa.array(cells), pa.array(home)], names=[*out.schema.names, "cell", "home"])

    placed = stored(classes.select("label", "dim", "node", "weight", "x").mapInArrow(assigned, PLACED), "placed")
    placed = _divided(placed, threshold, cell)
    # Left blocks hold home vectors only, right blocks all; a cell of one block is one task's work and moves once.
    shape = placed.groupBy("label", "dim", "cell").agg(F.ceil(F.count_if("home") / block).alias("nl"), F.ceil(F.count("*") / block).alias("nr")).where("nl > 0")
    part = placed.join(shape, ["label", "dim", "cell"])
    part = part.withColumn("lb", F.when(F.col("home"), F.pmod(F.xxhash64("node"), "nl"))).withColumn("rb", F.pmod(F.xxhash64("node", F.lit(3)), "nr"))
    both = F.array(F.struct(F.lit(0).cast("long").alias("i"), F.lit(0).cast("long").alias("j"), F.col("home").alias("l"), F.lit(True).alias("r")))
    each = F.concat(
        F.when(F.col("home"), F.transform(F.sequence(F.lit(0).cast("long"), F.col("nr") - 1), lambda j: F.struct(F.col("lb").alias("i"), j.alias("j"), F.lit(True).alias("l"), F.lit(False).alias("r")))).otherwise(F.array()),
        F.transform(F.sequence(F.lit(0).cast("long"), F.col("nl") - 1), lambda i: F.struct(i.alias("i"), F.col("rb").alias("j"), F.lit(False).alias("l"), F.lit(True).alias("r"))),
    )
    dealt = part.withColumn("b", F.explode(F.when((F.col("nl") == 1) & (F.col("nr") == 1), both).otherwise(each)))
    dealt = dealt.select("label", "dim", "cell", "b.*", "home", "node", "weight", "x")

    def compared(key: tuple, group: pa.Table) -> pa.Table:
        dim = key[1].as_py()
        x = _unit(group.column("x").combine_chunks(), dim)
        node, weight = (group.column(c).to_numpy() for c in ("node", "weight"))
        left, right = (np.flatnonzero(group.column(c).to_numpy()) for c in ("l", "r"))
        hit = np.zeros((len(left), len(right)), bool)
        for i in range(0, len(left), 512):
            hit[i : i + 512] = x[left[i : i + 512]] @ x[right].T >= threshold
        hit &= node[left][:, None] != node[right][None, :]
        to_left = hit @ weight[right].astype(np.float64)
        to_right = np.zeros(len(right))  # every partner of a vector is in its home cell, where it is on the left
        a, b = linked_groups(node[left], node[right], hit)
        out_l, out_r = hit.any(axis=1), hit.any(axis=0)
        return pa.table(
            {
                "node": np.concatenate([node[left][out_l], node[right][out_r]]),
                "n": np.concatenate([to_left[out_l], to_right[out_r]]).astype(np.int64),
                "least": np.concatenate([a[out_l], b[out_r]]),
            }
        )

    links = stored(dealt.groupBy("label", "dim", "cell", "i", "j").applyInArrow(compared, "node long, n long, least long"), "links")
    counts = links.groupBy("node").agg(F.sum("n").alias("n"))
    groups = components(links.select(F.col("node").alias("u"), F.col("least").alias("v"))).select(F.col("id").alias("node"), "component")
    groups = stored(groups.join(classes.select("node", "least_id"), "node"), "groups")
    named = groups.groupBy("component").agg(F.min("least_id").alias("component_id"))
    groups = groups.join(named, "component").select("node", "component_id")
    known = classes.select(*key, "node", "weight", "least_id").join(counts, "node", "left").join(groups, "node", "left")
    known = known.select(*key, (F.col("weight") - 1 + F.coalesce("n", F.lit(0))).alias("n_links"), F.coalesce("component_id", "least_id").alias("component_id"))
    good = v.where("ok").select("vec_id", *key).join(known, key).select("vec_id", "n_links", "component_id")
    alone = v.where("not ok").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return good.union(alone).withColumn("kept", F.col("vec_id").eqNullSafe(F.col("component_id")))
