"""Near-duplicate embeddings: spherical k-means cells, blocked cosine products within cells, one vector kept per group.

Equal vectors form one class, so a very common vector is compared once and counted by its number. k-means is fitted on
at most `FIT_ROWS` classes, picked by a hash of the values; all classes are then assigned. A class lives in the cell of
its nearest centre and visits every cell whose bisecting plane with its own is within half the chord of the threshold:
two vectors on either side of a plane are no nearer than the sum of their distances from it, so of each pair at the
threshold one visits where the other lives, and no pair is lost, whatever the centres are. Within a cell those that
live there and all members are dealt into blocks of about `BLOCK` by a hash, and each block of the ones with each of the
others is one task, so a cell of any size is many bounded tasks. Products are in double precision.
Vectors that are null, zero or hold null or non-finite values, or have another length than most of the fit's vectors, link
with nothing and are components of their own. Rows that share an id come out alike in component and kept.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from onepass.llm.common import Scratch, components, local_roots, slices

FIT_ROWS = 20_000
CELL_ROWS = 400
MAX_CELLS = 4096  # bound of the centres that are sent out: 4096 x dimensions doubles
BLOCK = 4096
ROUND_COPIES = 2_000_000  # copies of vectors that a round deals out, or one a class where that is more
THRESHOLD = 0.9


def _matrix(values: list[bytes]) -> np.ndarray:
    return np.frombuffer(b"".join(values), "<f8").reshape(len(values), -1)


def unit_classes(vectors: DataFrame, id_col: str, vector_col: str) -> DataFrame:
    """(vec_id, unit): the unit vector's doubles as bytes, null where it cannot link."""

    def run(batches):
        for batch in batches:
            for part in slices(batch, 1024):
                out = []
                for row in part.column(1).to_pylist():
                    x = np.array([np.nan if v is None else v for v in row], np.float64) if row else np.zeros(0)
                    top = np.abs(x).max() if len(x) else 0.0
                    if not len(x) or not np.isfinite(top) or top == 0 or np.isnan(x).any():
                        out.append(None)
                    else:
                        x = x / top
                        out.append((x / np.sqrt(x @ x)).astype("<f8").tobytes())
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(out, pa.binary())], ["vec_id", "unit"])

    slim = vectors.select(vectors[id_col].cast("long").alias("vec_id"), vectors[vector_col].cast("array<double>").alias("v"))
    return slim.mapInArrow(run, "vec_id long, unit binary")


def fit_centres(classes: DataFrame, n: int, cells: int, fit_rows: int = FIT_ROWS, steps: int = 12) -> np.ndarray:
    """Centres of spherical k-means, one unit row each, fitted in one task on a bounded sample of `classes(unit)`."""
    share = min(1.0, fit_rows / max(1, n))
    sample = classes.where(F.pmod(F.xxhash64("unit", F.lit(3)), F.lit(1 << 30)) < int(share * (1 << 30)) + 1).select("unit")

    def fit(batches):
        rows = sorted(x for b in batches for x in b.column(0).to_pylist())
        if not rows:
            return
        x = _matrix(rows)
        rng = np.random.default_rng(11)
        c = x[np.sort(rng.choice(len(x), min(cells, len(x)), replace=False))].copy()
        for _ in range(steps):
            near = np.concatenate([np.argmax(x[a : a + 4096] @ c.T, axis=1) for a in range(0, len(x), 4096)])
            total = np.zeros_like(c)
            np.add.at(total, near, x)
            size = np.sqrt((total**2).sum(axis=1, keepdims=True))
            new = np.where(size > 0, total / np.where(size > 0, size, 1), c)
            if np.allclose(new, c):
                break
            c = new
        yield pa.RecordBatch.from_arrays([pa.array([c.astype("<f8").tobytes()], pa.binary()), pa.array([c.shape[1]], pa.int32())], ["c", "d"])

    got = sample.repartition(1).mapInArrow(fit, "c binary, d int").collect()
    return np.frombuffer(got[0].c, "<f8").reshape(-1, got[0].d) if got else np.zeros((1, 1))


def assign_cells(classes: DataFrame, centres: np.ndarray, threshold: float = THRESHOLD) -> DataFrame:
    """(id, unit, m, home, visits, probes): the nearest cell of each class, and its own and the cells it visits as bits
    and as a list. A pair at the threshold is at most a chord apart, so one of the two is within half of it of the plane."""
    shared = classes.sparkSession.sparkContext.broadcast(centres)
    half = np.sqrt(max(0.0, 2 - 2 * threshold)) / 2

    def run(batches):
        c = shared.value
        norms = (c * c).sum(axis=1)
        for batch in batches:
            for part in slices(batch, 512):
                if not part.num_rows:
                    continue
                s = _matrix(part.column(1).to_pylist()) @ c.T
                home = np.argmax(s, axis=1)
                apart = np.sqrt(np.maximum(0.0, norms[home][:, None] + norms[None, :] - 2 * (c[home] @ c.T)))
                near = s[np.arange(len(s)), home][:, None] - s <= (half + 1e-6) * apart + 1e-6
                near[np.arange(len(s)), home] = True
                bits = [row.tobytes() for row in np.packbits(near, axis=1, bitorder="little")]
                lists = [np.flatnonzero(row).astype(np.int32) for row in near]
                yield pa.RecordBatch.from_arrays(
                    [part.column(0), part.column(1), part.column(2), pa.array(home.astype(np.int32)), pa.array(bits, pa.binary()), pa.array(lists, pa.list_(pa.int32()))],
                    ["id", "unit", "m", "home", "visits", "probes"],
                )

    return classes.select("id", "unit", "m").mapInArrow(run, "id long, unit binary, m long, home int, visits binary, probes array<int>")


def cell_sizes(placed: DataFrame, cells: int) -> DataFrame:
    """(cell, homes, members): how many live in each cell, and how many are there with those that visit it."""

    def run(batches):
        homes, members = np.zeros(cells, np.int64), np.zeros(cells, np.int64)
        for batch in batches:
            for part in slices(batch, 4096):
                visits = np.frombuffer(b"".join(part.column(1).to_pylist()), np.uint8).reshape(part.num_rows, -1)
                homes += np.bincount(part.column(0).to_numpy(), minlength=cells)
                members += np.unpackbits(visits, axis=1, count=cells, bitorder="little").sum(axis=0, dtype=np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(cells, dtype=np.int32)), pa.array(homes), pa.array(members)], ["cell", "homes", "members"])

    each = placed.select("home", "visits").mapInArrow(run, "cell int, homes long, members long")
    return each.groupBy("cell").agg(F.sum("homes").alias("homes"), F.sum("members").alias("members"))


def visitors(placed: DataFrame, low: int, high: int) -> DataFrame:
    """`placed` with `cell`, a row for each cell from low to before high that a class lives in or visits."""
    columns = ["id", "unit", "m", "home", "visits"]

    def run(batches):
        for batch in batches:
            for part in slices(batch, 1024):
                visits = np.frombuffer(b"".join(part.column(4).to_pylist()), np.uint8).reshape(part.num_rows, -1)
                bits = np.unpackbits(visits[:, low >> 3 : (high + 7) >> 3], axis=1, bitorder="little")[:, low & 7 :][:, : high - low]
                row, cell = np.nonzero(bits)
                for at in range(0, len(row), 4096):
                    copies = part.take(pa.array(row[at : at + 4096]))
                    yield pa.RecordBatch.from_arrays([*copies.columns, pa.array((cell[at : at + 4096] + low).astype(np.int32))], [*columns, "cell"])

    return placed.select(*columns).mapInArrow(run, "id long, unit binary, m long, home int, visits binary, cell int")


def rounds(sizes: list[tuple[int, int]], most: int) -> list[tuple[int, int]]:
    """Ranges (low, high) of cells that hold all of `sizes` [(cell, copies)], each of at most `most` copies or one cell."""
    out, low, total = [], None, 0
    for cell, copies in sizes:
        if low is not None and total + copies > most:
            out.append((low, cell))
            low = None
        if low is None:
            low, total = cell, 0
        total += copies
    return [*out, (low, sizes[-1][0] + 1)] if sizes else out


def embedding_duplicates(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", threshold: float = THRESHOLD, cell_rows: int = CELL_ROWS, block: int = BLOCK, scratch: Scratch | None = None, round_copies: int | None = None) -> DataFrame:
    """vec_id, n_links, component_id, kept: one row per row of `vectors`."""
    spark = vectors.sparkSession
    scratch = scratch or Scratch(spark)
    keyed = unit_classes(vectors, id_col, vector_col).select("vec_id", "unit", F.length("unit").alias("size"), F.xxhash64("unit", F.lit(1)).alias("h1"), F.xxhash64("unit", F.lit(2)).alias("h2"))
    # Rows travel under 128 bits that stand for their vector; the vectors themselves are written once, one for each class.
    units = scratch.table(keyed.drop("unit"))
    sizes = units.where("size is not null").groupBy("size").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "size").limit(1).collect()
    if not sizes:
        return units.select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept"))
    fits = F.col("size") == sizes[0].size
    classes = scratch.table(units.where(fits).groupBy("h1", "h2").agg(F.min("vec_id").alias("id"), F.count("*").alias("m")).where("id is not null"))
    n = classes.count()
    first = keyed.where(fits).select("h1", "h2", F.col("vec_id").alias("id"), "unit").join(classes, ["h1", "h2", "id"]).dropDuplicates(["h1", "h2", "id"])
    first = scratch.table(first.select("id", "unit", "m"))
    centres = fit_centres(first, n, int(np.clip(n // cell_rows, 1, MAX_CELLS)))
    placed = scratch.table(assign_cells(first, centres, threshold).drop("probes"))
    scratch.drop(first)
    # Blocks of a cell by hash; each block of those that live there and each block of members is a task of its own.
    blocks = lambda n: F.ceil(n / block).cast("int")
    counts = scratch.table(cell_sizes(placed, len(centres)).select("cell", "homes", "members", blocks(F.col("homes")).alias("hbs"), blocks(F.col("members")).alias("mbs")).where("hbs > 0"))
    mine = lambda n: F.pmod(F.xxhash64("id"), F.col(n)).cast("int")
    every = lambda n, tile: F.transform(F.sequence(F.lit(0), F.col(n) - 1), tile)
    tile = lambda hb, mb, asks: F.struct(hb.alias("hb"), mb.alias("mb"), F.lit(asks).alias("asks"))
    columns = ["id", "unit", "m", "home", "visits", "cell"]

    def tiled(low: int, high: int) -> DataFrame:
        here = visitors(placed, low, high).join(F.broadcast(counts.where(F.col("cell").between(low, high - 1))), "cell")
        asking = F.when(F.col("home") == F.col("cell"), every("mbs", lambda i: tile(mine("hbs"), i, True)))
        members = every("hbs", lambda i: tile(i, mine("mbs"), False))
        return here.select(*columns, F.explode(F.concat(members, F.coalesce(asking, F.slice(members, 1, 0)))).alias("tile")).select(*columns, "tile.*")

    def compare(key, table):
        cell = key[0].as_py()
        ids, m, home = (table.column(c).to_numpy() for c in ("id", "m", "home"))
        asks = table.column("asks").to_numpy(zero_copy_only=False)
        x = _matrix(table.column("unit").to_pylist())
        visits = np.frombuffer(b"".join(table.column("visits").to_pylist()), np.uint8).reshape(len(ids), -1)
        names, at = np.unique(ids, return_inverse=True)
        links, found = np.zeros(len(names), np.int64), []
        us, vs = np.flatnonzero(asks), np.flatnonzero(~asks)
        us, vs = us[np.argsort(ids[us], kind="stable")], vs[np.argsort(ids[vs], kind="stable")]
        there = x[vs].T
        for a in range(0, len(us), 512):
            hit = np.argwhere(x[us[a : a + 512]] @ there >= threshold)
            p, q = us[a : a + 512][hit[:, 0]], vs[hit[:, 1]]
            # Two that live here meet here, from both sides. A caller's pair belongs to the smaller of the two cells if both call on each other.
            called = (visits[p, home[q] >> 3] >> (home[q] & 7).astype(np.uint8)) & 1
            ok = np.where(home[q] == cell, ids[p] < ids[q], (home[q] > cell) | (called == 0))
            p, q = p[ok], q[ok]
            np.add.at(links, at[p], m[q])
            np.add.at(links, at[q], m[p])
            found.append((at[p], at[q]))
        p, q = (np.concatenate([f[k] for f in found]) if found else np.empty(0, np.int64) for k in (0, 1))
        roots = local_roots(len(names), p, q)
        some = np.flatnonzero(links)
        return pa.table({"id": names[some], "links": links[some], "root": names[roots[some]]})

    # Copies are dealt out in rounds of cells, so that no more of them are on disk at once than about one a class.
    most = max(ROUND_COPIES, n) if round_copies is None else round_copies
    part = None
    for low, high in rounds([(r.cell, r.homes * r.mbs + r.members * r.hbs) for r in counts.orderBy("cell").collect()], most):
        found = scratch.table(tiled(low, high).groupBy("cell", "hb", "mb").applyInArrow(compare, "id long, links long, root long"))
        part = found if part is None else part.union(found)
        spark.sparkContext._jvm.System.gc()  # shuffle files of a round go once the driver has let go of it
    linked = components(part.select(F.col("id").alias("src"), F.col("root").alias("dst")), scratch)
    sums = part.groupBy("id").agg(F.sum("links").alias("links"))
    named = classes.select("h1", "h2", "id", "m").join(sums, "id", "left").join(linked, "id", "left").select("h1", "h2", F.coalesce("component", "id").alias("component"), (F.coalesce("links", F.lit(0)) + F.col("m") - 1).alias("links"))
    out = units.join(named, ["h1", "h2"], "left")
    return out.select("vec_id", F.coalesce("links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component", "vec_id").alias("component_id"), (F.col("vec_id") == F.coalesce("component", "vec_id")).alias("kept"))


def op8_embedding_duplicates(spark, sf_dir: str) -> DataFrame:
    """All `embeddings`, cosine 0.9."""
    return embedding_duplicates(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))


OP8_SQL = """
WITH RECURSIVE v AS (
  SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings
), links AS (
  SELECT a.vec_id AS x, b.vec_id AS y FROM v a JOIN v b ON a.vec_id <> b.vec_id AND list_cosine_similarity(a.e, b.e) >= 0.9
), n AS (
  SELECT vec_id, count(y) AS n_links FROM v LEFT JOIN links ON x = vec_id GROUP BY vec_id
), reach(id, r) AS (
  SELECT vec_id, vec_id FROM v
  UNION
  SELECT reach.id, links.y FROM reach JOIN links ON links.x = reach.r
)
SELECT vec_id, n_links, component_id, vec_id = component_id AS kept
FROM n JOIN (SELECT id AS vec_id, min(r) AS component_id FROM reach GROUP BY id) USING (vec_id)
"""
