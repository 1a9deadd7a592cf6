"""Similarity join on word shingles: every link of Jaccard similarity >= percent/100, and its components.

1. Texts become sets of 64-bit hashes of distinct shingles. Equal sets are one class, known by a
   digest; everything below works on classes, so copies cost one row each.
2. Classes of one size band that share a token of their prefix (the rarest hashes, as many as a link must
   touch; the smaller of two needs fewer) form groups. Shingles that many texts share come last in that order, so shared passages do not
   make groups unless a text has little else. Postings of a hot token are dealt to several tasks.
3. Groups are cut into tiles of bounded size. Inside a tile members are sorted by size, so that the
   partners of one lie in one band; parity bitmaps of the classes bound overlaps from above (bits
   that differ count elements that differ). A tile hands on a spanning forest of the pairs within the
   bound, never all of them; its trees, joined over all tiles, are blocks: no link leaves a block.
4. The texts of blocks, and of no others, are read once more, by tiles of a block. There a pair within
   the bound is decided by intersecting sorted arrays, unless links have joined its ends already.
   A tile hands on a spanning forest of the links.
5. Groups and blocks of one tile are finished with that. Of those with more, members outside the
   largest tree meet the other tiles, again only across trees. Every pair of a group is thus compared
   or known to be connected, and a tile hands on fewer rows than it has members.

Nulls: a null text is empty; texts without words have no shingles and are linked with nothing, their
component is their own id. A null id takes part in links but names a component only if no other
id is there. Repeated rows, and ids that repeat with other texts, are rows like others: each is returned
with its own set. Ties need no order. Very long texts are taken whole. Empty tables give empty tables.
Columns other than id and text are not read, whatever their names.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from seqphrase.llm.bpe import byte_slices
from seqphrase.llm.common import bits_set, ddl_type, drop_staged, filter_bit, filter_bytes, heaviest, stage_table, text_or_empty, trimmed, whole_groups

#: Most shingles put last in the order (a broadcast of this bound), local count that reports one,
#: postings a bucket, members a tile and their shingles, shingles a task counts together.
HEAVY, HEAVY_LOCAL, BUCKET_ROWS, TILE_ROWS, TILE_SHINGLES, COUNTED = 65_536, 3, 1 << 19, 2048, 4_000_000, 1_500_000
U = np.uint64
TURN = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F], U)


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> U(30))) * U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U(27))) * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


LOWER = np.arange(256, dtype=np.uint64)
LOWER[65:91] += U(32)
SPACE = np.zeros(256, bool)
SPACE[[32, *range(9, 14)]] = True


def shingle_sets(texts: list[str], words: int = 5) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each text; fewer words than ``words`` are one shingle."""
    coded = [t.encode() for t in texts]
    raw = np.frombuffer(b" ".join(coded) + b" ", np.uint8)
    size = np.fromiter((len(c) + 1 for c in coded), np.int64, len(coded))
    begin = np.cumsum(size) - size
    none = np.empty(0, U)
    at = np.flatnonzero(~SPACE[raw])
    if not len(at):
        return [none for _ in texts]
    opens = np.concatenate([[True], np.diff(at) > 1])
    head = np.flatnonzero(opens)
    first = at[head]
    place = at - np.repeat(first, np.diff(np.append(head, len(at))))
    power = np.cumprod(np.concatenate([[U(1)], np.full(int(place.max()), 0x5851F42D4C957F2D, U)]))
    word = mix(np.add.reduceat((LOWER[raw[at]] + U(1)) * power[place], head))
    doc = np.searchsorted(begin, first, side="right") - 1
    cut = np.searchsorted(doc, np.arange(len(texts) + 1))
    n = len(word) - words + 1
    turns = TURN if words == len(TURN) else mix(np.arange(1, words + 1, dtype=U))
    rolled = np.zeros(max(n, 0), U)
    for k in range(words):
        rolled += word[k : k + n] * turns[k] if n > 0 else U(0)
    rolled = mix(rolled + U(words))
    out = []
    for a, b in zip(cut[:-1].tolist(), cut[1:].tolist()):
        if b - a >= words:
            out.append(np.unique(rolled[a : b - words + 1]))
        elif b > a:
            out.append(mix((word[a:b] * turns[: b - a]).sum(keepdims=True, dtype=U) + U(b - a)))
        else:
            out.append(none)
    return out


def digest(s: np.ndarray) -> tuple[int, int]:
    """128 bits of a set, as two signed 64-bit integers."""
    raw = hashlib.blake2b(s.tobytes(), digest_size=16).digest()
    return int.from_bytes(raw[:8], "little", signed=True), int.from_bytes(raw[8:], "little", signed=True)


def parity_bitmap(s: np.ndarray) -> bytes:
    """Parity of the set's hashes per bit; a power of two of bits, at least twice as many as elements (64 at least)."""
    bits = 1 << max(6, (2 * len(s) - 1).bit_length())
    return np.packbits((np.bincount((s & U(bits - 1)).astype(np.int64), minlength=bits) & 1).astype(bool)).tobytes()


def fold(bitmap: np.ndarray, width: int) -> np.ndarray:
    """Parity bitmaps of rows, folded to ``width`` bytes."""
    while bitmap.shape[1] > width:
        half = bitmap.shape[1] // 2
        bitmap = bitmap[:, :half] ^ bitmap[:, half:]
    return bitmap


def least_overlap(a, b, percent: int):
    """Smallest intersection that links sets of sizes a and b."""
    return -(-percent * (a + b) // (100 + percent))


def overlap_bound(size_a, map_a: list[bytes], size_b, map_b: list[bytes], percent: int) -> np.ndarray:
    """Most elements that pairs can share, from bit counts: (|a| + |b| - differing bits) / 2; -1 where that can't make a link."""
    size_a, size_b = np.asarray(size_a, np.int64), np.asarray(size_b, np.int64)
    near = 100 * np.minimum(size_a, size_b) >= percent * np.maximum(size_a, size_b)
    bound = np.full(len(size_a), -1, np.int64)
    width = np.array([(len(x), len(y)) for x, y in zip(map_a, map_b)]).reshape(-1, 2)
    for wa, wb in np.unique(width[near], axis=0):
        rows = np.flatnonzero(near & (width[:, 0] == wa) & (width[:, 1] == wb))
        low = min(wa, wb)
        x = fold(np.frombuffer(b"".join(map_a[i] for i in rows), np.uint8).reshape(len(rows), wa), low)
        y = fold(np.frombuffer(b"".join(map_b[i] for i in rows), np.uint8).reshape(len(rows), wb), low)
        most = (size_a[rows] + size_b[rows] - np.bitwise_count(x ^ y).sum(1, dtype=np.int64)) // 2
        bound[rows] = np.where(most >= least_overlap(size_a[rows], size_b[rows], percent), most, -1)
    return bound


def may_link(size_a, map_a: list[bytes], size_b, map_b: list[bytes], percent: int) -> np.ndarray:
    """Pairs that the bit counts can't rule out."""
    return overlap_bound(size_a, map_a, size_b, map_b, percent) >= 0


def text_of(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.select(F.col(id_col).alias("id"), text_or_empty(text_col).alias("text"))


def members_and_heavy(docs: DataFrame, words: int, id_col: str, text_col: str) -> DataFrame:
    """One pass: rows of kind 0 are texts (id, ref, more, n, bitmap); kind 1 shingles frequent in a task (ref, n)."""
    names = ["kind", "id", "ref", "more", "n", "bitmap"]

    def run(batches):
        seen: set = set()
        held, count = [], 0
        for b in batches:
            key_type = b.schema.field(0).type
            for lo, hi in byte_slices(b.column(1), 2_000_000):
                sets = shingle_sets(b.column(1).slice(lo, hi - lo).to_pylist(), words)
                marks = [digest(s) if len(s) else (None, None) for s in sets]
                cols = [np.zeros(len(sets), np.int32), b.column(0).slice(lo, hi - lo), [m[0] for m in marks], [m[1] for m in marks], [len(s) for s in sets], [parity_bitmap(s) if len(s) else None for s in sets]]
                yield record(cols, key_type)
                for m, s in zip(marks, sets):
                    if m not in seen and len(s):
                        seen.add(m)
                        held.append(s)
                        count += len(s)
                if count >= COUNTED:
                    yield frequent(held, key_type)
                    held, count, seen = [], 0, set()
        if held:
            yield frequent(held, key_type)

    def record(cols, key_type):
        kinds = [pa.int32(), key_type, pa.int64(), pa.int64(), pa.int64(), pa.binary()]
        return pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, t) for c, t in zip(cols, kinds)], names=names)

    def frequent(held, key_type):
        value, n = np.unique(np.concatenate(held), return_counts=True)
        value, n = value[n >= HEAVY_LOCAL].view(np.int64), n[n >= HEAVY_LOCAL]
        return record([np.ones(len(value), np.int32), pa.nulls(len(value), key_type), value, pa.nulls(len(value), pa.int64()), n, pa.nulls(len(value), pa.binary())], key_type)

    return text_of(docs, id_col, text_col).mapInArrow(trimmed(run), f"kind int, id {ddl_type(docs, id_col)}, ref bigint, more bigint, n bigint, bitmap binary")


def prefix(s: np.ndarray, heavy: np.ndarray, rank: np.ndarray, percent: int) -> tuple[np.ndarray, int]:
    """The rarest hashes of a set, as many as any link must share one of; and how many of them suffice towards sets no smaller."""
    length = len(s) + (-percent * len(s) // 100) + 1
    key = s >> U(1)
    if len(heavy):
        at = np.minimum(np.searchsorted(heavy, s), len(heavy) - 1)
        hit = heavy[at] == s
        key[hit] = (U(1) << U(63)) | rank[at[hit]]
    return s[np.argsort(key, kind="stable")[:length]], len(s) + (-2 * percent * len(s) // (100 + percent)) + 1


def partnered(token: np.ndarray, size: np.ndarray, inner: np.ndarray, percent: int) -> np.ndarray:
    """Postings, sorted by token and size, that have a partner: within the band, the smaller of the two in its ``inner`` prefix."""
    above, below = np.zeros((2, len(token)), bool)
    above[:-1] = inner[:-1] & (token[1:] == token[:-1]) & (percent * size[1:] <= 100 * size[:-1])
    last = np.maximum.accumulate(np.where(inner, np.arange(len(token)), -1))[:-1]  # the nearest inner posting before each
    below[1:] = (last >= 0) & (token[last] == token[1:]) & (percent * size[1:] <= 100 * size[last])
    return above | below


def shared_groups(docs: DataFrame, heavy: np.ndarray, rank: np.ndarray, hot: dict[int, int], buckets: int, words: int, percent: int, text_col: str) -> DataFrame:
    """``gid``, ``part``, ``size``, ``refs``: classes of one size band that share a prefix token, each list once per bucket.

    ``hot`` names the tokens (hash, count) whose postings are too many for one bucket: they are dealt
    to several, each of which gives a part of the group; ``size`` is then the count, at least the number of members.
    """
    hot_tokens = np.array(sorted(hot), U)

    def is_hot(t):
        return np.isin(t, hot_tokens) if len(hot_tokens) else np.zeros(len(t), bool)

    def post(batches):
        seen: set = set()
        token, ref, size, count = [], [], [], 0

        def flush():
            t, r, n = np.concatenate(token), np.concatenate(ref), np.concatenate(size)
            where = (np.where(is_hot(t), mix(t ^ mix(r.view(U))), t) % U(buckets)).astype(np.int64)
            order = np.argsort(where, kind="stable")
            where = where[order]
            cuts = np.append(np.flatnonzero(np.diff(where, prepend=-1)), len(where))
            spans = list(zip(cuts[:-1], cuts[1:]))
            packed = [pa.array([x[order[a:b]].tobytes() for a, b in spans], pa.binary()) for x in (t, r, n)]
            return pa.RecordBatch.from_arrays([pa.array([int(where[a]) for a, _ in spans], pa.int64()), *packed], names=["bucket", "token", "ref", "size"])

        for b in batches:
            for lo, hi in byte_slices(b.column(0), 2_000_000):
                for s in shingle_sets(b.column(0).slice(lo, hi - lo).to_pylist(), words):
                    if len(s) and (m := digest(s)[0]) not in seen:
                        seen.add(m)
                        p, few = prefix(s, heavy, rank, percent)
                        token.append(p)
                        ref.append(np.full(len(p), m, np.int64))
                        size.append((2 * len(s) + (np.arange(len(p)) < few)).astype(np.int32))  # the last bit marks the inner prefix
                        count += len(p)
                if count >= COUNTED:
                    yield flush()
                    token, ref, size, count = [], [], [], 0
        if token:
            yield flush()

    def meet(key, t):
        token, ref, size = (np.frombuffer(b"".join(t[c].to_pylist()), kind) for c, kind in (("token", U), ("ref", np.int64), ("size", np.int32)))
        order = np.lexsort((ref, size >> 1, token))
        token, ref, size = token[order], ref[order], size[order]
        new = np.concatenate([[True], (token[1:] != token[:-1]) | (ref[1:] != ref[:-1])])
        token, ref, size, inner = token[new], ref[new], (size[new] >> 1).astype(np.int64), (size[new] & 1).astype(bool)
        split = is_hot(token)
        keep = partnered(token, size, inner, percent) & ~split
        whole, own, n = token[keep], ref[keep], size[keep]
        apart = np.concatenate([[True], (whole[1:] != whole[:-1]) | (percent * n[1:] > 100 * n[:-1])]) if len(n) else np.empty(0, bool)
        cuts = np.append(np.flatnonzero(apart), len(n))
        lists = {np.sort(own[a:b]).tobytes() for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist())}
        rows = [np.frombuffer(x, np.int64) for x in lists]
        gids, parts, sizes = [digest(r)[0] for r in rows], [0] * len(rows), [len(r) for r in rows]
        for x in np.unique(token[split]):
            rows.append(ref[token == x])
            gids.append(int(mix(np.array([x], U)).view(np.int64)[0]))
            parts.append(key[0].as_py() + 1)
            sizes.append(hot[int(x)])
        return pa.table({"gid": pa.array(gids, pa.int64()), "part": pa.array(parts, pa.int64()), "size": pa.array(sizes, pa.int64()), "refs": pa.array(rows, pa.list_(pa.int64()))})

    posted = docs.select(text_or_empty(text_col).alias("text")).mapInArrow(trimmed(post), "bucket bigint, token binary, ref binary, size binary")
    return posted.groupBy("bucket").applyInArrow(meet, "gid bigint, part bigint, size bigint, refs array<bigint>").dropDuplicates(["gid", "part"])


def components(links: DataFrame, label: str = "links") -> DataFrame:
    """``ref``, ``root`` (smallest reachable) for every end of a link (a, b), by large and small stars."""
    edges = stage_table(links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct(), label)
    mark = None
    while True:
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        down = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(down, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(down.select("u", F.col("m").alias("v"))).where("u <> v").distinct()
        before, edges = edges, stage_table(small, label)
        drop_staged(before)
        now = edges.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
        if now == mark:
            return edges.select(F.col("u").alias("ref"), F.col("v").alias("root"))
        mark = now


def absorbed(roots: DataFrame, links: DataFrame) -> DataFrame:
    """Components after more links: only the roots that the new links touch are searched again."""
    top = lambda x: roots.select(F.col("ref").alias(x), F.col("root").alias(f"r{x}"))
    raised = links.join(top("a"), "a", "left").join(top("b"), "b", "left").select(F.coalesce("ra", "a").alias("a"), F.coalesce("rb", "b").alias("b"))
    up = components(raised)
    moved = roots.join(up.select(F.col("ref").alias("root"), F.col("root").alias("top")), "root", "left").select("ref", F.coalesce("top", "root").alias("root"))
    return stage_table(moved.unionByName(up), "roots")


class Tile:
    """Members of a tile, sorted by size: bitmaps as matrices by width, sets where the links are asked for."""

    def __init__(self, n: np.ndarray, maps: list[bytes], percent: int, sets: list[np.ndarray] | None = None):
        self.n, self.maps, self.percent, self.sets = n, maps, percent, sets
        self.width = np.fromiter((len(x) for x in maps), np.int64, len(maps))
        self.stop = np.searchsorted(n, 100 * n // percent, side="right")
        self.matrices: dict[int, tuple] = {}

    def bits(self, width: int) -> tuple:
        """(first row, matrix) of the members with bitmaps of ``width`` bytes and those twice as wide, folded; a band holds no others."""
        if width not in self.matrices:
            lo, mid, hi = (int(np.searchsorted(self.width, w, side="left")) for w in (width, 2 * width, 4 * width))
            raw = lambda a, b, w: np.frombuffer(b"".join(self.maps[a:b]), np.uint8).reshape(b - a, w)
            self.matrices[width] = lo, np.concatenate([raw(lo, mid, width), fold(raw(mid, hi, 2 * width), width)]).view(U)
        return self.matrices[width]

    def within_bound(self, i: int, j: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Of the members ``j``, none smaller than ``i``, those that may link with it, and their bounds."""
        first, rows = self.bits(int(self.width[i]))
        both = self.n[i] + self.n[j]
        most = (both - np.bitwise_count(rows[j - first] ^ rows[i - first]).sum(1, dtype=np.int64)) // 2
        ok = most >= least_overlap(self.n[i], self.n[j], self.percent)
        return j[ok], most[ok]

    def linked(self, i: int, j: np.ndarray) -> np.ndarray:
        """Of the members ``j`` those that link with ``i``, by intersecting sorted arrays."""
        mine, out, lo = self.sets[i], [], 0
        while lo < len(j):
            hi = lo + max(1, int(np.searchsorted(np.cumsum(self.n[j[lo:]]), 2_000_000)))
            theirs = np.concatenate([self.sets[x] for x in j[lo:hi]])
            size = self.n[j[lo:hi]]
            hit = mine[np.minimum(np.searchsorted(mine, theirs), len(mine) - 1)] == theirs
            both = np.add.reduceat(hit, np.cumsum(size) - size, dtype=np.int64)
            out.append(j[lo:hi][100 * both >= self.percent * (len(mine) + size - both)])
            lo = hi
        return np.concatenate(out) if out else j

    def forest(self, tree: np.ndarray, side: np.ndarray | None = None) -> list[tuple[int, int]]:
        """Pairs that join trees; ``tree`` is overwritten. With ``side``, only pairs of different sides are compared."""
        joined = []
        for i in range(len(self.n) - 1):
            j = np.arange(i + 1, self.stop[i])
            j = j[tree[j] != tree[i]] if side is None else j[(tree[j] != tree[i]) & (side[j] != side[i])]
            if not len(j):
                continue
            j, most = self.within_bound(i, j)
            if not len(j):
                continue
            if self.sets is not None:
                j = j[np.lexsort((-most, tree[j]))]
                best = np.unique(tree[j], return_index=True)[1]
                sure = self.linked(i, j[best])  # the most promising of each tree first
                rest = j[~np.isin(tree[j], tree[sure])]
                rest = rest[~np.isin(rest, j[best])]
                j = np.concatenate([sure, self.linked(i, rest)]) if len(rest) else sure
            for k in j.tolist():
                if tree[k] != tree[i]:
                    joined.append((i, k))
                    tree[tree == tree[k]] = tree[i]
        return joined


def spanning(rows: DataFrame, percent: int, words: int | None = None) -> DataFrame:
    """(a, b): a forest of each tile's pairs: within the bound, or linked where ``words`` says that rows hold texts.

    Rows: gid, tile (keys of a tile), ref, tree, side, and n, bitmap or else text. A side of -1 is compared
    with all. Tiles pass through the tasks one after the other, sorted; rows of a class that repeat are one.
    """
    first = ["gid", "tile"]

    def run(batches):
        for t, cuts in whole_groups(batches, first):
            a, b = [], []
            ref, tree, side = (t[c].to_numpy() for c in ("ref", "tree", "side"))
            held = None if words else (t["n"].to_numpy(), t["bitmap"].to_pylist())
            for lo, hi in zip(cuts[:-1], cuts[1:]):
                at = lo + np.unique(ref[lo:hi], return_index=True)[1]
                sets = None
                if words:
                    sets = shingle_sets(t["text"].slice(lo, hi - lo).take(pa.array(at - lo)).to_pylist(), words)
                    n = np.fromiter((len(x) for x in sets), np.int64, len(sets))
                else:
                    n = held[0][at]
                if len(at) < 2:
                    continue
                order = np.argsort(n, kind="stable")
                at, n = at[order], n[order]
                if words:
                    sets = [sets[k] for k in order]
                    maps = [parity_bitmap(x) for x in sets]
                else:
                    maps = [held[1][k] for k in at]
                apart = side[at] if side[lo] >= 0 else None
                for i, k in Tile(n, maps, percent, sets).forest(tree[at].copy(), apart):
                    a.append(ref[at[i]])
                    b.append(ref[at[k]])
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

    what = ["text"] if words else ["n", "bitmap"]
    dealt = rows.select(*first, "ref", "tree", "side", *what).repartition(*first).sortWithinPartitions(*first)
    return dealt.mapInArrow(trimmed(run), "a bigint, b bigint")


def first_tiles(rows: DataFrame) -> DataFrame:
    """Members (gid, ref, tiles, leader) dealt to the tiles of their group by hash; the leader is in each."""
    mine = F.pmod(F.xxhash64("ref"), F.col("tiles")).cast("bigint")
    every = F.when((F.col("tiles") > 1) & (F.col("ref") == F.col("leader")), F.sequence(F.lit(0).cast("bigint"), F.col("tiles") - 1)).otherwise(F.array(mine))
    return rows.withColumn("tile", F.explode(every)).withColumn("tree", F.col("ref")).withColumn("side", F.lit(-1).cast("bigint"))


def later_tiles(rows: DataFrame, roots: DataFrame) -> DataFrame:
    """Of groups with several tiles: members outside the largest tree against the rest, by pairs of tiles.

    With r tiles of outsiders and k of all, a member of the largest tree goes to r tiles and an outsider to r + k.
    """
    several = rows.where("tiles > 1").join(roots, "ref", "left").withColumn("tree", F.coalesce("root", "ref")).drop("root")
    sizes = several.groupBy("gid", "tree").agg(F.count(F.lit(1)).alias("n"), F.max("tiles").alias("most"))
    shape = sizes.groupBy("gid").agg(F.max_by("tree", F.struct("n", "tree")).alias("main"), F.sum("n").alias("all"), F.max("n").alias("inside"), F.max("most").alias("most")).where("all > inside")
    outer = F.ceil((F.col("all") - F.col("inside")) * F.col("most") / F.col("all")).cast("bigint")
    # One row of a group's shape for each of its tiles, so that members of a hot group meet it in many tasks.
    shape = shape.select("gid", "main", outer.alias("outer"), F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("most") - 1)).alias("place"))
    placed = several.withColumn("place", F.pmod(F.xxhash64("ref"), F.col("tiles")).cast("bigint")).join(shape, ["gid", "place"])
    own = F.pmod(F.xxhash64("ref", F.lit(1)), F.col("outer")).cast("bigint")
    zero = F.lit(0).cast("bigint")
    inside = F.transform(F.sequence(zero, F.col("outer") - 1), lambda i: F.struct((i * F.col("tiles") + F.col("place")).alias("tile"), F.lit(1).cast("bigint").alias("side")))
    to_main = F.transform(F.sequence(zero, F.col("tiles") - 1), lambda j: F.struct((own * F.col("tiles") + j).alias("tile"), zero.alias("side")))
    among = F.transform(F.sequence(zero, F.col("outer") - 1), lambda j: F.struct((-1 - F.least(own, j) * F.col("outer") - F.greatest(own, j)).alias("tile"), F.when(own == j, F.lit(-1)).otherwise(own).cast("bigint").alias("side")))
    # In a tile of one outsider tile with itself all are compared; in one of two, only members of different ones.
    return placed.withColumn("to", F.explode(F.when(F.col("tree") == F.col("main"), inside).otherwise(F.concat(to_main, among)))).withColumn("tile", F.col("to.tile")).withColumn("side", F.col("to.side"))


def connected(rows: DataFrame, percent: int, words: int | None, label: str) -> DataFrame:
    """``ref``, ``root`` of all members that are connected in some group of ``rows``, over all groups."""
    links = stage_table(spanning(first_tiles(rows), percent, words), label)
    roots = components(links, label)
    drop_staged(links)
    if rows.where("tiles > 1").isEmpty():
        return roots
    links = stage_table(spanning(later_tiles(rows, roots), percent, words), label)
    return roots if links.isEmpty() else absorbed(roots, links)


def texts_of(docs: DataFrame, blocks: DataFrame, words: int, id_col: str, text_col: str) -> DataFrame:
    """Rows of ``blocks`` with the text of their class. A filter of fixed size on ids keeps the other texts out of the shuffle."""
    wanted = filter_bytes(blocks.select("id"), filter_bit("id"))

    def read(batches):
        seen: set = set()
        for b in batches:
            b = b.filter(pa.array(bits_set(wanted, b.column(0).to_numpy())))
            for lo, hi in byte_slices(b.column(1), 2_000_000):
                texts = b.column(1).slice(lo, hi - lo)
                refs = [digest(s)[0] if len(s) else None for s in shingle_sets(texts.to_pylist(), words)]
                new = [r is not None and r not in seen and not seen.add(r) for r in refs]
                yield pa.RecordBatch.from_arrays([pa.array(refs, pa.int64()), texts], names=["ref", "text"]).filter(pa.array(new, pa.bool_()))

    given = text_of(docs, id_col, text_col).select(filter_bit("id").alias("at"), "text")
    return given.mapInArrow(trimmed(read), "ref bigint, text string").join(blocks.drop("id"), "ref")


def near_duplicates(docs: DataFrame, words: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: id, n_shingles, component_id (smallest id reachable by links)."""
    read = stage_table(members_and_heavy(docs, words, id_col, text_col), "shingles")
    members = read.where("kind = 0").select("id", "ref", "more", "n", "bitmap")
    full = members.where("n > 0").groupBy("ref").agg(F.min("id").alias("id"), F.first("n").alias("n"), F.first("bitmap").alias("bitmap"), F.min("more").alias("lo"), F.max("more").alias("hi"))
    sure = F.when(F.col("lo") == F.col("hi"), F.col("n")).otherwise(F.raise_error(F.lit("two sets share a 64-bit digest")).cast("bigint"))
    classes = stage_table(full.select("ref", "id", sure.alias("n"), "bitmap"), "classes")
    frequent = stage_table(read.where("kind = 1").groupBy("ref").agg(F.sum("n").alias("n")), "frequent")
    top = sorted(heaviest(frequent, "n", HEAVY).collect(), key=lambda r: (-r["n"], r["ref"]))  # at most HEAVY rows
    heavy = np.array([r["ref"] for r in top], np.int64).view(U)
    rank = np.arange(len(heavy), 0, -1).astype(U)
    order = np.argsort(heavy)
    postings = (classes.agg(F.sum("n")).first()[0] or 0) * (100 - percent) // 100
    hot = {int(np.int64(r["ref"]).view(U)): int(r["n"]) for r in top if r["n"] > BUCKET_ROWS}
    groups = shared_groups(docs, heavy[order], rank[order], hot, int(postings // BUCKET_ROWS) + 1, words, percent, text_col)
    drop_staged(frequent)
    leader = F.when(F.col("part") == 0, F.element_at("refs", 1))
    members_of = groups.select("gid", leader.alias("leader"), F.ceil(F.col("size") / TILE_ROWS).cast("bigint").alias("tiles"), F.explode("refs").alias("ref"))
    grouped = stage_table(members_of.join(classes.select("ref", "n", "bitmap"), "ref"), "groups")
    block = connected(grouped, percent, None, "bounds")
    drop_staged(grouped)
    block = block.unionByName(block.select(F.col("root").alias("ref"), "root").distinct())
    inside = stage_table(block.join(classes.select("ref", "id", "n"), "ref"), "blocks")
    shape = inside.groupBy("root").agg(F.greatest(F.ceil(F.count(F.lit(1)) / TILE_ROWS), F.ceil(F.sum("n") / TILE_SHINGLES)).cast("bigint").alias("tiles"))
    several = shape.where("tiles > 1")  # at most one row per TILE_ROWS classes
    blocks = inside.join(several, "root", "left").select(F.col("root").alias("gid"), F.col("root").alias("leader"), F.coalesce("tiles", F.lit(1).cast("bigint")).alias("tiles"), "ref", "id")
    read_again = stage_table(texts_of(docs, blocks, words, id_col, text_col), "texts")
    roots = connected(read_again, percent, words, "links")
    drop_staged(read_again)
    top_of = classes.select("ref", "id").join(roots, "ref", "left").withColumn("root", F.coalesce("root", "ref"))
    least = top_of.groupBy("root").agg(F.min("id").alias("least"))
    named = top_of.join(least, "root").select("ref", F.col("least").alias("component_id"))
    out = members.join(named, "ref", "left")
    return out.select(F.col("id").alias(id_col), F.col("n").alias("n_shingles"), F.when(F.col("ref").isNull(), F.col("id")).otherwise(F.col("component_id")).alias("component_id"))
