"""Embedding near-duplicates by lattice hashing.

Unit vectors are turned by seeded random rotations and read in blocks of eight coordinates. Each block, scaled,
is decoded to its nearest point of the lattice E8; a table's bucket is the points of BLOCKS blocks together. For
the block coordinates whose decoding was least certain, neighbouring cells are probed as well, so each vector
sits in 1 + PROBES buckets of each of TABLES tables.

Stages, each a table:

1. Vectors of one direction collapse to a class with its number of rows, by a narrow table of hashes.
2. Buckets are a shuffle of 16 bytes a row: 40 bits of bucket, CHECK_BITS signs of the vector and its node.
   Rows without a partner of like signs go, buckets of equal members are kept once.
3. Inside buckets, sketches of SKETCH_BITS signs connect families: limits lie so many deviations above what a
   cosine of 0.9 gives that a true pair fails one in some ten thousand. Large buckets are handled as ``units`` says.
4. Within a family all pairs are verified once by cosine in double precision, one unit for each pair of its
   blocks: counts per vector and a spanning forest leave a unit, never a list of pairs.

Defined results: vectors that are null, empty, zero or hold null or non-finite components link with nothing, as do
vectors of another dimension than their counterpart; every row is a vector of its own, also where a vec_id
repeats (with the same vector or another); a row with a null vec_id counts as a vector, never names a component
that holds an id and is kept only where its component has none; an empty table gives an empty result; labels and
other columns are never read.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from isoband.llm.common import bound_batches, cut
from isoband.llm.components import components, stars
from isoband.llm.units import BOTH, LEFT, RIGHT, by_unit, checked, dealt, forest_rows, linked, sides, with_parts
from isoband.llm.words import mix

COSINE = 0.9
TABLES, BLOCKS, PROBES = 8, 3, 7
SCALE = 3.2
#: Signs of random directions: bits differ with chance angle / pi, 0.1436 at a cosine of 0.9.
CHECK_BITS, CHECK_LIMIT = 24, 10
SKETCH_BITS, SKETCH_LIMIT = 512, 106
BLOCK = 512
WHOLE_LIST = 100_000
SMALL_LIST = 16


def _nearest_d8(x: np.ndarray) -> np.ndarray:
    """Nearest point of D8 (integers with an even sum) to each row."""
    r = np.rint(x)
    odd = (r.sum(1).astype(np.int64) & 1) == 1
    if odd.any():
        gap = x[odd] - r[odd]
        worst = np.abs(gap).argmax(1)
        at = np.arange(len(worst))
        r[np.flatnonzero(odd), worst] += np.where(gap[at, worst] >= 0, 1.0, -1.0)
    return r


def nearest_e8(x: np.ndarray) -> np.ndarray:
    """Nearest point of E8 = D8 and D8 + (1/2, ..., 1/2), doubled so that it is integral."""
    a, b = _nearest_d8(x), _nearest_d8(x - 0.5) + 0.5
    pick = ((x - a) ** 2).sum(1) <= ((x - b) ** 2).sum(1)
    return (2 * np.where(pick[:, None], a, b)).astype(np.int64)


def _neighbours(x: np.ndarray, home: np.ndarray, count: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """The ``count`` lattice points that follow the nearest, met by stepping across the closest cell walls.

    The 240 shortest vectors of E8 are the cell's neighbours; the wall towards m is nearest where x.m is largest.
    """
    roots = shortest()
    gain = (x - home / 2.0) @ roots.T
    best = np.argpartition(-gain, count - 1, axis=1)[:, :count]
    best.sort(axis=1)
    best = np.take_along_axis(best, np.argsort(-np.take_along_axis(gain, best, 1), axis=1, kind="stable"), 1)
    return [(home + (2 * roots[best[:, k]]).astype(np.int64), 1.0 - np.take_along_axis(gain, best[:, k : k + 1], 1)[:, 0]) for k in range(count)]


@lru_cache(maxsize=1)
def shortest() -> np.ndarray:
    """The 240 shortest vectors of E8, from the rule that defines them."""
    out = []
    for i in range(8):
        for j in range(i + 1, 8):
            for a in (1.0, -1.0):
                for b in (1.0, -1.0):
                    v = np.zeros(8)
                    v[i], v[j] = a, b
                    out.append(v)
    for bits in range(256):
        signs = np.array([1.0 if bits >> k & 1 else -1.0 for k in range(8)])
        if (signs < 0).sum() % 2 == 0:
            out.append(signs / 2)
    return np.array(out)


def projections(dim: int, seed: int = 17, tables: int = TABLES, blocks: int = BLOCKS) -> np.ndarray:
    """(tables * blocks, dim, 8): orthonormal columns scaled to keep expected lengths, from seeded rotations."""
    rng = np.random.default_rng(seed)
    need, cols = tables * blocks * 8, []
    while sum(c.shape[1] for c in cols) < need:
        wide = max(dim, 8)
        q = np.linalg.qr(rng.standard_normal((wide, wide)))[0][:dim]
        cols.append(q[:, : wide - wide % 8])
    flat = np.concatenate(cols, axis=1)[:, :need] * np.sqrt(dim / 8.0)
    return flat.T.reshape(tables * blocks, 8, dim).transpose(0, 2, 1)


def bucket_keys(unit: np.ndarray, where: np.ndarray, *, tables: int = TABLES, blocks: int = BLOCKS, probes: int = PROBES, scale: float = SCALE) -> np.ndarray:
    """(rows, tables, 1 + probes) 64-bit keys of the buckets each unit vector sits in; the first is its own cell."""
    n = len(unit)
    out = np.zeros((n, tables, 1 + probes), np.uint64)
    spread = np.random.default_rng(3).integers(1, 1 << 62, 8, dtype=np.uint64) | np.uint64(1)
    with np.errstate(over="ignore"):
        for t in range(tables):
            own, options = [], []
            for b in range(blocks):
                x = (unit @ where[t * blocks + b]) * scale / np.sqrt(8.0)
                home = nearest_e8(x)
                code = lambda p: mix((p.astype(np.uint64) * spread).sum(1, dtype=np.uint64) + np.uint64(b + 1))  # noqa: B023, E731
                own.append(code(home))
                options += [(b, code(p), loss) for p, loss in _neighbours(x, home, probes)]
            whole = sum(own, np.zeros(n, np.uint64))
            out[:, t, 0] = mix(whole + np.uint64(t))
            losses = np.stack([o[2] for o in options], axis=1)
            order = np.argsort(losses, axis=1, kind="stable")[:, :probes]
            changed = np.stack([whole - own[b] + c for b, c, _ in options], axis=1)
            for p in range(probes):
                out[:, t, 1 + p] = mix(np.take_along_axis(changed, order[:, p : p + 1], 1)[:, 0] + np.uint64(t))
    return out


def unit_rows(vectors: list) -> tuple[np.ndarray, list[np.ndarray]]:
    """(mask of usable vectors, their unit rows in double precision), whatever their dimensions."""
    size = np.array([0 if v is None else len(v) for v in vectors], np.int64)
    ok, rows = np.zeros(len(vectors), bool), {}
    for dim in np.unique(size[size > 0]):
        at = np.flatnonzero(size == dim)
        x = np.array([[np.nan if c is None else c for c in vectors[k]] if not isinstance(vectors[k], np.ndarray) or vectors[k].dtype == object else vectors[k] for k in at], np.float64)
        with np.errstate(invalid="ignore"):
            top = np.abs(x).max(1)
        good = np.isfinite(x).all(1) & (top > 0)
        x = x[good] / top[good, None]
        x /= np.sqrt((x * x).sum(1))[:, None]
        ok[at[good]] = True
        rows.update(zip(at[good].tolist(), x))
    return ok, [rows[k] for k in np.flatnonzero(ok)]


@lru_cache(maxsize=4)
def _directions(dim: int) -> np.ndarray:
    return projections(dim)


@lru_cache(maxsize=4)
def _signs(dim: int) -> np.ndarray:
    return np.random.default_rng(23).standard_normal((dim, SKETCH_BITS))


def _by_dimension(pdf: pd.DataFrame) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(row numbers, unit rows) of the usable vectors of each dimension in a batch."""
    ok, rows = unit_rows(list(pdf["e"]))
    at = np.flatnonzero(ok)
    size = np.array([len(x) for x in rows], np.int64)
    for dim in np.unique(size):
        pick = np.flatnonzero(size == dim)
        yield at[pick], np.stack([rows[k] for k in pick])


def _hashed(source: DataFrame) -> DataFrame:
    """k, dim (0: links with nothing), h1, h2 (128-bit hash of the direction): narrow rows, the vectors stay where they are."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            dim, digest = np.zeros(len(pdf), np.int64), np.zeros((len(pdf), 2), np.int64)
            for at, unit in _by_dimension(pdf):
                dim[at] = unit.shape[1]
                digest[at] = [np.frombuffer(xxhash.xxh3_128_digest(u.tobytes()), np.int64) for u in unit]
            yield pd.DataFrame({"k": pdf["k"].astype("Int64"), "dim": dim, "h1": digest[:, 0], "h2": digest[:, 1]})

    return source.mapInPandas(run, "k long, dim long, h1 long, h2 long")


def _carriers(source: DataFrame, classes: DataFrame) -> DataFrame:
    """node, e: the vector of each class, found again by id and direction; a shuffle by both, so copies spread out."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            for at, unit in _by_dimension(pdf):
                digest = np.array([np.frombuffer(xxhash.xxh3_128_digest(u.tobytes()), np.int64) for u in unit])
                yield pd.DataFrame({"rep": pdf["k"].iloc[at].astype("Int64").to_numpy(), "h1": digest[:, 0], "h2": digest[:, 1], "e": [pdf["e"].iloc[i] for i in at]}).astype({"rep": "Int64"})

    rows = source.mapInPandas(run, f"rep long, h1 long, h2 long, e {source.schema['e'].dataType.simpleString()}")
    same = rows["rep"].eqNullSafe(classes["rep"]) & (rows["h1"] == classes["h1"]) & (rows["h2"] == classes["h2"])
    return rows.join(classes, same).select("node", "e")


def _places(carriers: DataFrame) -> DataFrame:
    """spot, node: the buckets of every vector. A spot is 40 bits of bucket and CHECK_BITS signs of the vector."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            nodes = pdf["node"].to_numpy(np.int64)
            for at, unit in _by_dimension(pdf):
                for s in range(0, len(at), 2000):
                    here, u = nodes[at[s : s + 2000]], unit[s : s + 2000]
                    keys = bucket_keys(u, _directions(u.shape[1])).reshape(len(u), -1) + np.uint64(u.shape[1])
                    signs = ((u @ _signs(u.shape[1])[:, :CHECK_BITS]) > 0) @ (np.uint64(1) << np.arange(CHECK_BITS, dtype=np.uint64))
                    spots = (mix(keys) >> np.uint64(CHECK_BITS) << np.uint64(CHECK_BITS)) | signs[:, None].astype(np.uint64)
                    yield pd.DataFrame({"spot": spots.ravel().view(np.int64), "node": np.repeat(here, spots.shape[1])})

    return carriers.mapInPandas(run, "spot long, node long")


def _alive(bucket: np.ndarray, check: np.ndarray) -> np.ndarray:
    """Rows (sorted by bucket) that have a partner in their bucket whose check differs in at most CHECK_LIMIT bits."""
    out = np.zeros(len(bucket), bool)
    starts = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1]])
    size = np.diff(np.r_[starts, len(bucket)])
    for d in range(1, min(16, int(size.max(initial=1)))):
        near = (bucket[d:] == bucket[:-d]) & (np.bitwise_count(check[d:] ^ check[:-d]) <= CHECK_LIMIT)
        out[d:] |= near
        out[:-d] |= near
    for s, n in zip(starts[size > 16], size[size > 16]):
        c = check[s : s + n]
        for k in range(0, n, 256):
            near = np.bitwise_count(c[k : k + 256, None] ^ c[None, :]) <= CHECK_LIMIT
            out[s + k : s + min(k + 256, n)] |= near.sum(1) > 1
    return out


def _lists(places: DataFrame) -> DataFrame:
    """(list, node): buckets of two vectors or more that may be similar, buckets of equal members once."""
    spark = places.sparkSession

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        spot, node = np.zeros(0, np.uint64), np.zeros(0, np.int64)
        hot = None

        def lists(spot: np.ndarray, node: np.ndarray) -> list:
            bucket, check = spot >> np.uint64(CHECK_BITS), spot & np.uint64((1 << CHECK_BITS) - 1)
            new = np.r_[True, (bucket[1:] != bucket[:-1]) | (node[1:] != node[:-1])]
            bucket, check, node = bucket[new], check[new], node[new]
            alone = np.r_[True, bucket[1:] != bucket[:-1]] & np.r_[bucket[1:] != bucket[:-1], True]
            bucket, check, node = bucket[~alone], check[~alone], node[~alone]
            if not len(bucket):
                return []
            live = _alive(bucket, check)
            bucket, node = bucket[live], node[live]
            at = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1]]) if len(bucket) else np.zeros(0, int)
            return [(None, np.unique(x)) for x in np.split(node, at[1:]) if len(x) > 1]

        def frame(out: list) -> pd.DataFrame:
            return pd.DataFrame({"bucket": pd.array([x[0] for x in out], "Int64"), "nodes": [x[1] for x in out]})

        for pdf in batches:
            spot, node = np.r_[spot, pdf["spot"].to_numpy(np.int64).view(np.uint64)], np.r_[node, pdf["node"].to_numpy(np.int64)]
            if not len(spot):
                continue
            last = spot[-1] >> np.uint64(CHECK_BITS)
            cut_at = int(np.searchsorted(spot >> np.uint64(CHECK_BITS), last))
            out = []
            if hot is not None and (cut_at or last != hot):
                # the hot bucket ends inside this batch
                stop = int(np.searchsorted(spot >> np.uint64(CHECK_BITS), hot, side="right"))
                out.append((int(hot), np.unique(node[:stop])))
                spot, node, cut_at, hot = spot[stop:], node[stop:], cut_at - stop, None
            if cut_at > 0:
                out += lists(spot[:cut_at], node[:cut_at])
                spot, node = spot[cut_at:], node[cut_at:]
            if len(spot) > WHOLE_LIST:
                # a long bucket leaves in pieces, which its own key brings together again
                out.append((int(last), np.unique(node)))
                spot, node, hot = spot[:0], node[:0], last
            if out:
                yield frame(out)
        out = [(int(hot), np.unique(node))] if hot is not None and len(node) else lists(spot, node) if len(spot) else []
        if out:
            yield frame(out)

    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
    # the lowest sign bits of a spot do not decide its partition; signed order keeps a bucket together
    bucket = F.shiftrightunsigned("spot", CHECK_BITS)
    found = cut(places.repartition(tasks, bucket).sortWithinPartitions(bucket, "node").mapInPandas(run, "bucket long, nodes array<long>"))
    short = found.where("bucket IS NULL").select("nodes").distinct().select(F.xxhash64("nodes", F.lit(1)).alias("list"), "nodes")
    longer = found.where("bucket IS NOT NULL").select(F.xxhash64("bucket", F.lit(2)).alias("list"), "nodes")
    return short.unionByName(longer).select("list", F.explode("nodes").alias("node")).distinct()


def _families(carriers: DataFrame, lists: DataFrame, block: int) -> DataFrame:
    """(node, family): what sketches of the vectors connect inside buckets."""

    def sketches(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            nodes = pdf["node"].to_numpy(np.int64)
            for at, unit in _by_dimension(pdf):
                bits = np.packbits(unit @ _signs(unit.shape[1]) > 0, axis=1)
                yield pd.DataFrame({"node": nodes[at], "bits": [b.tobytes() for b in bits]})

    def work(pdf: pd.DataFrame, starts: np.ndarray) -> Iterator[pd.DataFrame]:
        nodes, bits = pdf["node"].to_numpy(np.int64), np.frombuffer(b"".join(pdf["bits"]), np.uint64).reshape(len(pdf), -1)
        size = np.diff(starts)
        unit = np.repeat(np.arange(len(size)), size)
        small = (size <= SMALL_LIST)[unit] & (pdf["side"].to_numpy() == BOTH)
        found = []
        # short lists all at once: every row against the next, the one after it and so on
        for d in range(1, SMALL_LIST):
            i = np.flatnonzero(small[d:] & (unit[d:] == unit[:-d]))
            if not len(i):
                break
            i = i[np.bitwise_count(bits[i] ^ bits[i + d]).sum(1, dtype=np.int64) <= SKETCH_LIMIT]
            found.append(np.stack([nodes[i], nodes[i + d]], axis=1))
        large = np.flatnonzero((size > SMALL_LIST) | (pdf["side"].to_numpy()[starts[:-1]] != BOTH))
        for k in large:
            for left, right, same in sides(pdf, starts[k : k + 2]):
                differ = np.zeros((len(left), len(right)), np.int16)
                for w in range(bits.shape[1]):
                    differ += np.bitwise_count(bits[left, w][:, None] ^ bits[right, w][None, :])
                i, j = np.nonzero(differ <= SKETCH_LIMIT)
                found.append(np.stack([nodes[left[i]], nodes[right[j]]], axis=1))
        pairs = np.concatenate(found) if found else np.zeros((0, 2), np.int64)
        if len(pairs):
            yield pd.DataFrame(stars(pairs), columns=["u", "v"])

    known = carriers.mapInPandas(sketches, "node long, bits binary")
    edges = linked(cut(lists), "list", lambda units: known.join(checked(cut(units)), "node"), work, block)
    return components(edges).withColumnRenamed("component", "family")


def _verified(carriers: DataFrame, families: DataFrame, classes: DataFrame, least: float, block: int) -> DataFrame:
    """(u, null, n) weighted links of each node and (u, v, 0) forests, by the exact cosines of all pairs of a family.

    A family is dealt into blocks and each pair of blocks is one unit: counts need every pair, so a vector is
    sent once for every block of its family.
    """

    def work(pdf: pd.DataFrame, starts: np.ndarray) -> Iterator[pd.DataFrame]:
        nodes, sizes = pdf["node"].to_numpy(np.int64), pdf["size"].to_numpy(np.int64)
        for left, right, same in sides(pdf, starts):
            _, x = unit_rows(list(pdf["e"].iloc[left]))
            x = np.stack(x)
            y = x if same else np.stack(unit_rows(list(pdf["e"].iloc[right]))[1])
            hit = x @ y.T >= least
            if same:
                np.fill_diagonal(hit, False)
            n = [(left, hit @ sizes[right])] + ([] if same else [(right, hit.T @ sizes[left])])
            at, n = np.concatenate([p for p, _ in n]), np.concatenate([c for _, c in n])
            edges: list = []
            forest_rows(nodes, ((left[i], right[j]) for i, j in np.argwhere(np.triu(hit, 1) if same else hit).tolist()), edges)
            u = np.r_[nodes[at[n > 0]], np.array([e[0] for e in edges], np.int64)]
            v = pd.array([None] * int((n > 0).sum()) + [int(e[1]) for e in edges], "Int64")
            if len(u):
                yield pd.DataFrame({"u": u, "v": v, "n": np.r_[n[n > 0], np.zeros(len(edges), np.int64)]})

    placed = with_parts(families.select("family", "node"), "family", block).withColumn("parts", F.coalesce("parts", F.lit(1)))
    placed = placed.withColumn("part", dealt(F.col("node"), F.col("parts"))).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    side = F.when(F.col("part") == F.col("other"), BOTH).when(F.col("part") < F.col("other"), LEFT).otherwise(RIGHT)
    units = cut(placed.select("family", F.least("part", "other").alias("a"), F.greatest("part", "other").alias("b"), side.alias("side"), "node"))
    units = cut(checked(units).join(classes.select("node", "size"), "node"))
    return cut(by_unit(carriers.join(checked(units), "node"), "family", work, "u long, v long, n long"))


def near_duplicates(spark: SparkSession, vectors: DataFrame, *, least: float = COSINE, block: int = BLOCK) -> DataFrame:
    """vec_id, n_links, component_id, kept for every row of ``vectors`` (vec_id, embedding)."""
    bound_batches(spark)
    source = vectors.select(F.col("vec_id").cast("long").alias("k"), F.col("embedding").alias("e"))
    rows = cut(_hashed(source))
    classes = rows.where("dim > 0").groupBy("h1", "h2").agg(F.min("k").alias("rep"), F.count("*").alias("size"))
    classes = cut(classes)
    # a class goes by its smallest id, unless that id is null or the smallest of several classes
    clash = cut(classes.groupBy("rep").agg(F.count("*").alias("_n")).where("_n > 1 OR rep IS NULL").select(F.col("rep").alias("_rep")))
    own = -1 - F.pmod(F.xxhash64("h1", "h2"), F.lit(1 << 62))
    named = classes.join(checked(clash.withColumn("_odd", F.lit(True))), F.col("rep").eqNullSafe(F.col("_rep")), "left")
    classes = cut(named.select("h1", "h2", "rep", "size", F.when(F.col("_odd"), own).otherwise(F.col("rep")).alias("node")))
    odd = not clash.isEmpty()
    copies = classes.where("size > 1").limit(1).count() > 0
    carriers = cut(_carriers(source, classes)) if odd or copies else source.select(F.col("k").alias("node"), "e")
    families = cut(_families(carriers, _lists(_places(carriers)), block))
    out = _verified(carriers, families, classes, least, block)
    links = out.where("v IS NULL").groupBy(F.col("u").alias("node")).agg(F.sum("n").alias("n"))
    found = components(out.where("v IS NOT NULL").select("u", "v"))
    if odd:
        # the smallest id of a component may not be the smallest node
        least_id = found.join(classes, "node").groupBy("component").agg(F.min("rep").alias("name"))
        found = found.join(least_id, "component").select("node", F.col("name").alias("component"))
    known = links.join(found, "node", "left").select("node", "n", F.lit(True).alias("in_links"), "component")
    each = classes.join(checked(cut(known)), "node", "left").select(
        "h1", "h2", (F.col("size") - 1 + F.coalesce("n", F.lit(0))).alias("n_links"), F.when(F.col("in_links"), F.col("component")).otherwise(F.col("rep")).alias("component")
    )
    some = each.where("n_links > 0")
    full = rows.join(checked(cut(some)), ["h1", "h2"], "left")
    component = F.when(F.col("n_links").isNotNull() & (F.col("dim") > 0), F.col("component")).otherwise(F.col("k"))
    n = F.when(F.col("dim") > 0, F.coalesce("n_links", F.lit(0))).otherwise(0).cast("long")
    return full.select(F.col("k").alias("vec_id"), n.alias("n_links"), component.alias("component_id"), F.col("k").eqNullSafe(component).alias("kept"))
