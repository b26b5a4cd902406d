"""Near-duplicate vectors by int8 tile products with proven error bounds.

Only vectors of one label (and length) are compared. Equal vectors are one class
first. Classes are grouped into tiles around pivots, a bounded sample of them,
so that a tile's vectors point one way; a pair of tiles is skipped if the angle
between their centres, less the widest angle in each, exceeds the threshold's.

In a tile, a unit vector x is s*q + e with whole numbers q in -127..127. The
products of the q are exact (they are sums of at most 2**24, so the float32
units of the processor give them without rounding), and

    |x . y - s_x s_y (q_x . q_y)| <= |e_x| |y| + |s_x q_x| |e_y|

with the norms rounded up. Only pairs that this leaves at or above the threshold
are computed again, in double precision from the stored components.

A pair of tiles gives, for each class that has a link there, its number of linked
vectors and the least class it reaches within the pair: no more rows than the
tiles hold, however many links there are. Components are joined from those.

Defined results: a vector that is null, zero, or has null or non-finite
components, and one without label, has no link and is its own component; rows
with a repeated vec_id are vectors of their own; other columns are ignored; an
empty table gives no rows; a null vec_id links, is counted and joins others, but
names no component (one of null ids alone has a null component_id), and is kept
only there. Vectors of any finite length are compared: each is first divided by
the power of two next to its largest component, which changes no cosine.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from deltafix.graph.components import components

from . import common


def quantised(unit: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(q, s, bound of |e|, bound of |s q|) of unit row vectors."""
    s = np.abs(unit).max(axis=1) / 127.0
    q = np.rint(unit / s[:, None]).astype(np.int8)
    near = q * s[:, None]
    up = 1 + 1e-12
    return q, s, np.linalg.norm(unit - near, axis=1) * up + 1e-15, np.linalg.norm(near, axis=1) * up + 1e-15


def scaled(raw: np.ndarray) -> np.ndarray:
    """Rows whose largest component is between 0.5 and 1, by exact powers of two."""
    return np.ldexp(raw, -np.frexp(np.abs(raw).max(axis=1))[1][:, None])


def unit_rows(raw: np.ndarray) -> np.ndarray:
    near = scaled(raw)
    return near / np.linalg.norm(near, axis=1)[:, None]


def linked(a: np.ndarray, b: np.ndarray, threshold: float, rows: int = 1024) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Indexes of all pairs of rows with cosine >= threshold, some at a time.

    a, b: components in double precision, no zero rows.
    """
    a, b = scaled(a), scaled(b)
    qa, sa, ea, na = quantised(unit_rows(a))
    qb, sb, eb, _ = quantised(unit_rows(b))
    right = qb.astype(np.float32).T.copy()
    la, lb = np.linalg.norm(a, axis=1), np.linalg.norm(b, axis=1)
    for at in range(0, len(a), rows):
        end = min(len(a), at + rows)
        about = (qa[at:end].astype(np.float32) @ right) * sa[at:end, None] * sb[None, :]
        # float32 scaling of the product and the unit rows' own rounding
        slack = ea[at:end, None] * (1 + 1e-12) + na[at:end, None] * eb[None, :] + 1e-5
        i, j = np.nonzero(about + slack >= threshold)
        for k in range(0, len(i), 50_000):
            x, y = i[k : k + 50_000] + at, j[k : k + 50_000]
            sure = np.einsum("ij,ij->i", a[x], b[y]) / (la[x] * lb[y]) >= threshold
            yield x[sure], y[sure]


def _roots(n: int, pairs: Iterator[tuple[np.ndarray, np.ndarray]]):
    """Least index that each of n reaches by the pairs, as a function of them."""
    parent = np.arange(n)
    for x, y in pairs:
        while len(x):
            a, b = parent[x], parent[y]
            lo, hi = np.minimum(a, b), np.maximum(a, b)
            np.minimum.at(parent, hi, lo)
            while True:
                up = parent[parent]
                if (up == parent).all():
                    break
                parent = up
            left = parent[x] != parent[y]
            x, y = x[left], y[left]
    return parent


def tile_links(a: dict, b: dict | None, threshold: float) -> list[tuple[int, int, int]]:
    """(class, linked vectors, least class reached) of one tile, or a pair of them.

    A tile has `rep` (ascending or not), `copies` and `vectors`.
    """
    ra, ca, va = a["rep"], a["copies"], a["vectors"]
    rb, cb, vb = (ra, ca, va) if b is None else (b["rep"], b["copies"], b["vectors"])
    reps = ra if b is None else np.concatenate([ra, rb])
    order = np.argsort(reps)
    rank = np.empty(len(reps), np.int64)
    rank[order] = np.arange(len(reps))
    shift = 0 if b is None else len(ra)
    n_links = np.zeros(len(reps), np.int64)

    def pairs():
        for x, y in linked(va, vb, threshold):
            if b is None:
                keep = x != y
                x, y = x[keep], y[keep]
            else:
                np.add.at(n_links, y + shift, ca[x])
            np.add.at(n_links, x, cb[y])
            yield rank[x], rank[y + shift]

    root = _roots(len(reps), pairs())
    some = np.flatnonzero(n_links)
    return list(zip(reps[some].tolist(), n_links[some].tolist(), reps[order[root[rank[some]]]].tolist(), strict=True))


def near_duplicates(vectors: DataFrame, threshold: float = 0.98, tile_rows: int = 2048, most_pivots: int = 1024) -> DataFrame:
    """(vec_id, n_links, component_id, kept), one row for each row of `vectors`.

    most_pivots bounds the sample of classes that serve as pivots, over all labels.
    """
    spark = vectors.sparkSession
    common.ship(spark)
    named = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("label"), F.col("embedding").cast("array<double>").alias("embedding"))
    bad = F.exists("embedding", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == F.lit(float("inf"))))
    some = F.exists("embedding", lambda x: x != 0)
    fine = F.col("label").isNotNull() & F.col("embedding").isNotNull() & ~F.coalesce(bad, F.lit(True)) & F.coalesce(some, F.lit(False))
    marked = named.withColumn("fine", F.coalesce(fine, F.lit(False)))
    classes = common.written(marked.where("fine").groupBy("label", "embedding").agg(F.min("vec_id").alias("least_id"), F.count("*").alias("copies")).withColumn("dims", F.size("embedding")).withColumn("rep", F.monotonically_increasing_id()), "vector-classes")

    # a class goes by its place in that table, as its ids may be null
    n = classes.count()
    per_tile = max(1, tile_rows // 4)
    pivots = common.sampled(classes, "rep", n, min(most_pivots, max(1, n // per_tile))).select("label", "dims", "rep", "embedding").collect()
    by_group: dict = {}
    for r in pivots:
        by_group.setdefault((r.label, r.dims), []).append((r.rep, r.embedding))
    table = {k: unit_rows(np.array([e for _, e in sorted(v)], float)) for k, v in by_group.items()}
    held = spark.sparkContext.broadcast(table)

    def nearest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            labels, dims = batch.column("label").to_pylist(), batch.column("dims").to_numpy()
            flat, offsets = batch.column("embedding").flatten().to_numpy(zero_copy_only=False), np.concatenate([[0], np.cumsum(dims)])
            out = np.zeros(len(labels), np.int64)
            groups: dict = {}
            for i, key in enumerate(zip(labels, dims.tolist(), strict=True)):
                groups.setdefault(key, []).append(i)
            for key, rows in groups.items():
                if key in held.value:
                    x = scaled(np.stack([flat[offsets[i] : offsets[i + 1]] for i in rows]))
                    out[rows] = (x @ held.value[key].T).argmax(axis=1)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(out)], names=[*batch.schema.names, "pivot"])

    kind = T.StructType([*classes.schema.fields, T.StructField("pivot", T.LongType())])
    placed = common.written(classes.mapInArrow(nearest, kind), "vectors-at-pivots")
    # cells beyond a tile's size are dealt over several tiles
    cells = placed.groupBy("label", "dims", "pivot").agg(F.ceil(F.count("*") / F.lit(tile_rows)).cast("long").alias("shares"))
    tile = F.struct("label", "dims", "pivot", F.pmod(F.xxhash64("rep"), F.col("shares")).alias("share"))
    dealt = placed.join(cells, ["label", "dims", "pivot"]).withColumn("name", F.to_json(tile))
    out = "label string, dims int, name string, rep array<long>, copies array<long>, vectors binary, centre array<double>, width double"
    schema = pa.schema([("label", pa.string()), ("dims", pa.int32()), ("name", pa.string()), ("rep", pa.list_(pa.int64())), ("copies", pa.list_(pa.int64())), ("vectors", pa.binary()), ("centre", pa.list_(pa.float64())), ("width", pa.float64())])

    def gathered(t: pa.Table) -> pa.Table:
        reps = t.column("rep").to_numpy()
        dims = t.column("dims")[0].as_py()
        v = t.column("embedding").combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(-1, dims)
        u = unit_rows(v)
        c = u.mean(axis=0)
        size = np.linalg.norm(c)
        c = c / size if size > 1e-9 else u[0]
        width = float(np.arccos(np.clip(u @ c, -1, 1)).max()) + 1e-7
        return pa.Table.from_pylist([{"label": str(t.column("label")[0].as_py()), "dims": dims, "name": t.column("name")[0].as_py(), "rep": reps.tolist(), "copies": t.column("copies").to_pylist(), "vectors": v.tobytes(), "centre": c.tolist(), "width": width}], schema=schema)

    # a group is a tile: about tile_rows classes, however large a label is
    tiles = common.written(dealt.select("label", "dims", "name", "rep", "copies", "embedding").groupBy("name").applyInArrow(gathered, out), "tiles")
    near = tiles.select("label", "dims", "name", "centre", "width")
    a, b = near.alias("a"), near.alias("b")
    dot = F.aggregate(F.zip_with("a.centre", "b.centre", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    apart = F.acos(F.greatest(F.lit(-1.0), F.least(F.lit(1.0), dot)))
    reach = F.col("a.width") + F.col("b.width") + F.lit(float(np.arccos(threshold)) + 1e-6)
    pairs = a.join(b, (F.col("a.label") == F.col("b.label")) & (F.col("a.dims") == F.col("b.dims")) & (F.col("a.name") <= F.col("b.name"))).where((F.col("a.name") == F.col("b.name")) | (apart <= reach)).select(F.col("a.name").alias("one"), F.col("b.name").alias("two"))
    pairs = common.written(pairs, "tile-pairs")
    body = tiles.select("name", "dims", "rep", "copies", "vectors")
    one = body.select(*(F.col(c).alias(f"{c}_1") for c in body.columns))
    two = body.select("name", *(F.col(c).alias(f"{c}_2") for c in body.columns if c != "name"))
    work = pairs.join(one, F.col("one") == F.col("name_1")).join(two, F.col("two") == F.col("name"))
    links_out = pa.schema([("rep", pa.int64()), ("linked", pa.int64()), ("least", pa.int64())])

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                get = lambda c: batch.column(c)[i]  # noqa: B023, E731

                def side(k: int) -> dict:
                    return {"rep": np.array(get(f"rep_{k}").as_py(), np.int64), "copies": np.array(get(f"copies_{k}").as_py(), np.int64), "vectors": np.frombuffer(get(f"vectors_{k}").as_buffer(), np.float64).reshape(-1, get("dims_1").as_py())}

                rows = tile_links(side(1), None if get("one").as_py() == get("two").as_py() else side(2), threshold)
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], schema=links_out)

    found = common.written(work.repartition("one", "two").select("one", "two", "dims_1", "rep_1", "copies_1", "vectors_1", "rep_2", "copies_2", "vectors_2").mapInArrow(compare, "rep long, linked long, least long"), "vector-links")
    joined = components(found, "rep", "least")
    total = found.groupBy("rep").agg(F.sum("linked").alias("linked"))
    # a component's name is its least vec_id
    names = joined.join(classes.select("rep", "least_id"), F.col("node") == F.col("rep")).groupBy("component").agg(F.min("least_id").alias("name"))
    named_by = joined.join(names, "component").select(F.col("node").alias("rep"), "name", F.lit(True).alias("has_links"))
    state = classes.join(total, "rep", "left").join(named_by, "rep", "left").select("label", "embedding", (F.coalesce("linked", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.when(F.col("has_links"), F.col("name")).otherwise(F.col("least_id")).alias("component_id"))
    good = marked.where("fine").join(state, ["label", "embedding"]).select("vec_id", "n_links", "component_id")
    rest = marked.where("NOT fine").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return good.union(rest).withColumn("kept", F.col("vec_id").eqNullSafe(F.col("component_id")))
