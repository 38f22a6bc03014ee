"""N-gram Jaccard join: documents whose sets of five-word shingles overlap to 80 % or more, by T-occurrence search.

Stages, each a table:

1. Every text gets its shingle set (64-bit hashes), set size, a 128-bit hash of the whole set and a parity
   sketch. Equal sets form a class; its smallest doc_id stands for it from here on.
2. Shingles are ordered by (frequent, hash). A shingle is frequent if a map-side count says that it makes up more than SHARE
   of all shingles, so at most 1 / SHARE of them exist at any corpus size; this bounded list is broadcast. Two
   similar sets must share one of their first n - ceil(0.8 n) + 1 shingles in any common order; those prefixes
   form the inverted lists. Lists with equal members are kept once.
3. Within a list, pairs that the set sizes or the parity sketches rule out are dropped: two sets differ in at
   least as many shingles as their parity bits differ, so no similar pair is lost. What remains connects candidate
   families. Long lists are handled in blocks, see ``units``: parts that are already connected are not compared.
4. Families (in blocks, likewise) get the T-occurrence search on whole sets, as
   DivideSkip does: for a query that needs T hits, its L longest lists are put aside, the short ones are merged,
   records seen at least T - L times are binary-probed in the long lists, and those that reach the overlap are
   links. The merge adds up all short lists in one counting pass, which visits what a heap would pop in turn.

Only spanning forests of links leave a unit; components come from them, so a group of many near copies costs no
list of its pairs, and no link between different texts is lost.

Defined results: null and empty texts and texts without words have no shingle and link with nothing; a text of
fewer than five words is one shingle; texts are read whole; repeated rows and copies share a component; a null
doc_id is returned with a null component; an empty table gives an empty result; other columns are never read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from isoband.llm.common import bound_batches, cut
from isoband.llm.components import components, stars
from isoband.llm.units import BOTH, checked, forest_rows, linked, sides
from isoband.llm.words import mix, windows, word_hashes

WORDS = 5
PERCENT = 80
SHARE = 1e-6
BLOCK = 256
#: Sketches are small: so many times more of them make a block.
SKETCH_BLOCKS = 8
ROWS_AT_ONCE = 64
SMALL_LIST = 8
WHOLE_LIST = 512
SKETCH_BITS = 1024
CHUNK = 2_000_000


def shingle_set(text: str | None, words: int = WORDS) -> np.ndarray:
    """Sorted distinct shingle hashes of a text."""
    return np.unique(windows(word_hashes(text), words))


def prefix_length(n: int, percent: int = PERCENT) -> int:
    return n - -(-percent * n // 100) + 1


def prefix(sets: np.ndarray, frequent: np.ndarray, percent: int = PERCENT) -> np.ndarray:
    """The first shingles of a set in the order (frequent, hash)."""
    if len(frequent):
        at = np.searchsorted(frequent, sets)
        common = frequent[np.minimum(at, len(frequent) - 1)] == sets
        sets = np.concatenate([sets[~common], sets[common]])
    return sets[: prefix_length(len(sets), percent)] if len(sets) else sets


def sketch_bits(n: int) -> int:
    """A power of two that keeps pace with the set, so that sketches of unlike sets differ enough to tell."""
    return max(SKETCH_BITS, 1 << (n - 1).bit_length()) if n else SKETCH_BITS


def sketch(sets: np.ndarray) -> np.ndarray:
    """Parity of the number of shingles that fall on each of ``sketch_bits`` bits."""
    bits = sketch_bits(len(sets))
    return np.packbits(np.bincount((mix(sets) & np.uint64(bits - 1)).astype(np.int64), minlength=bits).astype(np.uint8) & 1)


def folded(bits: np.ndarray, size: int) -> np.ndarray:
    """A sketch brought down to ``size`` bytes; parities of bits that fall together add up."""
    while bits.shape[-1] > size:
        half = bits.shape[-1] // 2
        bits = bits[..., :half] ^ bits[..., half:]
    return bits


def similar(overlap, nx, ny, percent: int = PERCENT):
    return 100 * overlap >= percent * (nx + ny - overlap)


def may_be_similar(sketches: list[np.ndarray], n: np.ndarray, left: np.ndarray, right: np.ndarray, percent: int = PERCENT) -> np.ndarray:
    """Mask (left, right) over rows: sizes and sketches allow similarity. Pairs are compared at the shorter sketch."""
    size = np.array([len(x) for x in sketches])
    if len(left) > ROWS_AT_ONCE:
        return np.concatenate([may_be_similar(sketches, n, left[k : k + ROWS_AT_ONCE], right, percent) for k in range(0, len(left), ROWS_AT_ONCE)])
    nx, ny = n[left][:, None], n[right][None, :]
    least = np.minimum(nx, ny)
    hit = similar(least, nx, ny, percent)
    for s in np.unique(np.r_[size[left], size[right]]):
        li, ri = np.flatnonzero(size[left] >= s), np.flatnonzero(size[right] >= s)
        mine = hit[np.ix_(li, ri)] & (np.minimum(size[left[li]][:, None], size[right[ri]][None, :]) == s)
        if not mine.any():
            continue
        li, ri = li[mine.any(1)], ri[mine.any(0)]
        at = np.ix_(li, ri)
        mine = np.minimum(size[left[li]][:, None], size[right[ri]][None, :]) == s
        bx = np.stack([folded(sketches[k], s) for k in left[li]]).view(np.uint64)
        by = np.stack([folded(sketches[k], s) for k in right[ri]]).view(np.uint64)
        differ = np.zeros(mine.shape, np.int64)
        for w in range(0, bx.shape[1], 16):
            differ += np.bitwise_count(bx[:, None, w : w + 16] ^ by[None, :, w : w + 16]).sum(2, dtype=np.int64)
        # the overlap is at most half of what the sizes leave after the differing bits
        most = np.minimum((nx[li] + ny[:, ri] - differ) // 2, least[at])
        hit[at] &= ~mine | similar(most, nx[li], ny[:, ri], percent)
    return hit


class TOccurrence:
    """Inverted lists of a block of sets, searched by DivideSkip."""

    def __init__(self, sets: list[np.ndarray]) -> None:
        self.sizes = np.array([len(s) for s in sets], np.int64)
        tokens = np.concatenate(sets) if sets else np.zeros(0, np.uint64)
        owner = np.repeat(np.arange(len(sets)), self.sizes)
        order = np.argsort(tokens, kind="stable")
        self.owner = owner[order]
        self.tokens, self.starts = np.unique(tokens[order], return_index=True)
        self.ends = np.r_[self.starts[1:], len(order)]

    def overlaps(self, query: np.ndarray, percent: int = PERCENT) -> tuple[np.ndarray, np.ndarray]:
        """(records, overlaps) of the records that are similar to the query."""
        none = np.zeros(0, np.int64)
        need = -(-percent * len(query) // 100)
        if not len(self.tokens) or not len(query):
            return none, none
        at = np.searchsorted(self.tokens, query)
        at = at[self.tokens[np.minimum(at, len(self.tokens) - 1)] == query]
        if len(at) < need:
            return none, none
        length = self.ends[at] - self.starts[at]
        aside = int(min(need - 1, need / (0.1 * np.log2(max(int(length.max()), 2)) + 1.0)))
        by_length = np.argsort(length, kind="stable")
        short, long = at[by_length[: len(at) - aside]], at[by_length[len(at) - aside :]]
        seen = np.bincount(np.concatenate([self.owner[self.starts[k] : self.ends[k]] for k in short]), minlength=len(self.sizes))
        found = np.flatnonzero(seen >= need - aside)
        count = seen[found]
        for k in long:
            if not len(found):
                break
            members = self.owner[self.starts[k] : self.ends[k]]
            where = np.searchsorted(members, found)
            count = count + (members[np.minimum(where, len(members) - 1)] == found)
        ok = similar(count, len(query), self.sizes[found], percent)
        return found[ok], count[ok]


def _profiles(docs: DataFrame, words: int) -> DataFrame:
    """Per document (kind 0): n, set hash, sketch. Per chunk (kind 1): shingles that are frequent in it, with counts."""
    key = docs.schema["k"].dataType.simpleString()

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        seen: set[bytes] = set()
        held: list[np.ndarray] = []
        size = 0

        def frequent() -> pd.DataFrame:
            tokens, count = np.unique(np.concatenate(held), return_counts=True)
            many = count >= max(2.0, SHARE * size)
            m = int(many.sum())
            return pd.DataFrame({"kind": 1, "k": [None] * m, "n": count[many], "hi": tokens[many].view(np.int64), "lo": 0, "bits": [None] * m})

        for pdf in batches:
            rows = []
            for k, text in zip(pdf["k"], pdf["t"]):
                s = shingle_set(text, words)
                digest = xxhash.xxh3_128_digest(s.tobytes())
                hi, lo = np.frombuffer(digest, np.int64)
                rows.append((0, k, len(s), int(hi), int(lo), sketch(s).tobytes()))
                if len(s) and digest not in seen:
                    seen.add(digest)
                    held.append(s)
                    size += len(s)
                if size >= CHUNK:
                    yield frequent()
                    held, size = [], 0
                    seen.clear()
            out = pd.DataFrame(rows, columns=["kind", "k", "n", "hi", "lo", "bits"])
            out["k"] = out["k"].astype(object)
            yield out
        if size:
            yield frequent()

    return docs.mapInPandas(run, f"kind int, k {key}, n long, hi long, lo long, bits binary")


def _lists(docs: DataFrame, frequent: np.ndarray, words: int, percent: int) -> DataFrame:
    """Inverted lists of prefixes with two members or more: (list, sig), each set of members once."""
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast(frequent)

    def prefixes(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            seen: set[int] = set()
            tokens, sigs = [], []

            def rows() -> pd.DataFrame:
                return pd.DataFrame({"token": np.concatenate(tokens).view(np.int64), "sig": np.repeat(np.array([s for s, _ in sigs], np.int64), [n for _, n in sigs])})

            for text in pdf["t"]:
                s = shingle_set(text, words)
                if not len(s):
                    continue
                sig = int(np.frombuffer(xxhash.xxh3_128_digest(s.tobytes()), np.int64)[0])
                if sig in seen:
                    continue
                seen.add(sig)
                p = prefix(s, shared.value, percent)
                tokens.append(p)
                sigs.append((sig, len(p)))
                if len(tokens) >= 500:
                    yield rows()
                    tokens, sigs = [], []
            if tokens:
                yield rows()

    def members(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        """Rows sorted by (token, sig): lists up to WHOLE_LIST come out as arrays, longer ones in pieces under their token."""
        token, held, long = None, [], False
        for pdf in batches:
            t, s = pdf["token"].to_numpy(), pdf["sig"].to_numpy()
            new = np.r_[True, (t[1:] != t[:-1]) | (s[1:] != s[:-1])] if len(t) else np.zeros(0, bool)
            t, s = t[new], s[new]
            starts = np.flatnonzero(np.r_[True, t[1:] != t[:-1]]) if len(t) else np.zeros(0, int)
            ends = np.r_[starts[1:], len(t)]
            out: list[tuple[int | None, np.ndarray]] = []
            # lists that lie within the batch and have one member need no look
            for k in np.flatnonzero((ends - starts > 1) | (np.arange(len(starts)) == 0) | (np.arange(len(starts)) == len(starts) - 1)):
                a, b = starts[k], ends[k]
                if t[a] != token:
                    if token is not None and (long or len(held) > 1):
                        out.append((token if long else None, np.array(held, np.int64)))
                    token, held, long = t[a], [], False
                held += [x for x in s[a:b].tolist() if not held or x != held[-1]]
                if len(held) > WHOLE_LIST:
                    out.append((token, np.array(held[:-1], np.int64)))
                    held, long = held[-1:], True
            if out:
                yield pd.DataFrame({"token": pd.array([x[0] for x in out], "Int64"), "sigs": [x[1] for x in out]})
        if token is not None and (long or len(held) > 1):
            yield pd.DataFrame({"token": pd.array([token if long else None], "Int64"), "sigs": [np.array(held, np.int64)]})

    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = docs.mapInPandas(prefixes, "token long, sig long").repartition(tasks, "token").sortWithinPartitions("token", "sig")
    found = rows.mapInPandas(members, "token long, sigs array<long>")
    short = found.where("token IS NULL").select("sigs").distinct().select(F.xxhash64("sigs", F.lit(1)).alias("list"), "sigs")
    longer = found.where("token IS NOT NULL").select(F.xxhash64("token", F.lit(2)).alias("list"), "sigs")
    return short.unionByName(longer).select("list", F.explode("sigs").alias("sig"))


def _candidates(lists: DataFrame, classes: DataFrame, percent: int, block: int) -> DataFrame:
    """(u, v) over class representatives: they connect the pairs of a list that sizes and sketches allow."""

    def work(pdf: pd.DataFrame, starts: np.ndarray) -> Iterator[pd.DataFrame]:
        nodes, n, side = pdf["node"].to_numpy(np.int64), pdf["n"].to_numpy(np.int64), pdf["side"].to_numpy()
        raw = pdf["bits"].to_numpy()
        size, length = np.diff(starts), np.fromiter(map(len, raw), np.int64, len(raw))
        plain = (size <= SMALL_LIST) & (side[starts[:-1]] == BOTH) & (np.maximum.reduceat(length, starts[:-1]) * 8 == SKETCH_BITS)
        found = [_short_lists(nodes, n, raw, size, plain)]
        sketches = [np.frombuffer(x, np.uint8) for x in raw] if not plain.all() else []
        for k in np.flatnonzero(~plain):
            for left, right, same in sides(pdf, starts[k : k + 2]):
                hit = may_be_similar(sketches, n, left, right, percent)
                i, j = np.nonzero(np.triu(hit, 1) if same else hit & (nodes[left][:, None] != nodes[right][None, :]))
                found.append(np.stack([nodes[left[i]], nodes[right[j]]], axis=1))
        pairs = np.concatenate(found)
        if len(pairs):
            yield pd.DataFrame(stars(pairs), columns=["u", "v"])

    def _short_lists(nodes: np.ndarray, n: np.ndarray, raw: np.ndarray, size: np.ndarray, plain: np.ndarray) -> np.ndarray:
        """Pairs of short lists of equal sketches, all lists at once: every row against the next, the one after it and so on."""
        rows = np.flatnonzero(np.repeat(plain, size))
        if not len(rows):
            return np.zeros((0, 2), np.int64)
        unit = np.repeat(np.arange(len(size)), size)[rows]
        bits = np.frombuffer(b"".join(raw[rows]), np.uint64).reshape(len(rows), -1)
        nodes, n, out = nodes[rows], n[rows], [np.zeros((0, 2), np.int64)]
        for d in range(1, SMALL_LIST):
            i = np.flatnonzero(unit[d:] == unit[:-d])
            if not len(i):
                break
            least, total = np.minimum(n[i], n[i + d]), n[i] + n[i + d]
            some = similar(least, total, 0, percent)
            i, least, total = i[some], least[some], total[some]
            differ = np.bitwise_count(bits[i] ^ bits[i + d]).sum(1, dtype=np.int64)
            i = i[similar(np.minimum((total - differ) // 2, least), total, 0, percent)]
            out.append(np.stack([nodes[i], nodes[i + d]], axis=1))
        return np.concatenate(out)

    rows = lists.join(classes.select("sig", F.col("rep").alias("node")), "sig").select("list", "node")
    known = classes.select(F.col("rep").alias("node"), "n", "bits")
    return linked(cut(rows), "list", lambda units: units.join(known, "node"), work, SKETCH_BLOCKS * block)


def _links(docs: DataFrame, families: DataFrame, words: int, percent: int, block: int) -> DataFrame:
    """(u, v): they connect the true links inside families, found by T-occurrence search on whole sets."""

    def work(pdf: pd.DataFrame, starts: np.ndarray) -> Iterator[pd.DataFrame]:
        nodes, texts = pdf["node"].to_numpy(np.int64), pdf["t"].to_numpy()
        out: list = []
        for left, right, same in sides(pdf, starts):
            sets = {k: shingle_set(texts[k], words) for k in {*left.tolist(), *right.tolist()}}
            index = TOccurrence([sets[k] for k in right.tolist()])
            pairs = []
            for i, k in enumerate(left.tolist()):
                found, _ = index.overlaps(sets[k], percent)
                pairs += [(k, right[j]) for j in found.tolist() if (j > i if same else nodes[right[j]] != nodes[k])]
            forest_rows(nodes, pairs, out)
        if out:
            yield pd.DataFrame(out, columns=["u", "v"])

    texts = docs.select(F.col("k").alias("node"), "t")
    rows = families.select(F.col("component").alias("family"), "node")
    return linked(rows, "family", lambda units: texts.join(checked(cut(units)), "node"), work, block)


def similar_groups(
    spark: SparkSession, docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", words: int = WORDS, percent: int = PERCENT, block: int = BLOCK,
) -> DataFrame:
    """id, n_shingles, component_id (smallest id reachable by links, itself included)."""
    bound_batches(spark)
    narrow = docs.select(F.col(id_col).cast("long").alias("k"), F.col(text_col).alias("t"))
    profiles = cut(_profiles(narrow, words))
    each = profiles.where("kind = 0").select("k", "n", "hi", "lo", "bits")
    classes = cut(each.where("n > 0 AND k IS NOT NULL").groupBy("hi", "lo").agg(F.min("k").alias("rep"), F.max("n").alias("n"), F.max("bits").alias("bits")).withColumn("sig", F.col("hi")))
    total = each.agg(F.sum("n")).first()[0] or 0
    counted = profiles.where("kind = 1").groupBy("hi").agg(F.sum("n").alias("n")).where(F.col("n") >= max(64.0, SHARE * total))
    frequent = np.sort(np.array([r[0] for r in counted.select("hi").collect()], np.int64).view(np.uint64))
    lists = cut(_lists(narrow.where("k IS NOT NULL"), frequent, words, percent))
    families = cut(components(_candidates(lists.distinct(), classes, percent, block)))
    found = components(_links(narrow, families, words, percent, block))
    rep = classes.select("hi", "lo", "rep")
    out = each.select("k", "n", "hi", "lo").join(rep, ["hi", "lo"], "left").join(found, F.col("rep") == F.col("node"), "left")
    component = F.when(F.col("n") > 0, F.coalesce("component", "rep")).otherwise(F.col("k"))
    return out.select(F.col("k").alias(id_col), F.col("n").alias("n_shingles"), component.alias("component_id"))
