"""Near duplicates by a grouped prefix join on word shingles.

Tokens (64-bit hashes of shingles) are put in one order for all documents, frequent ones last. Sets that are
similar share at least ``COMMON`` tokens (fewer only where sets of fewer can be similar) among the first n - ceil(t n) + COMMON. Documents with the same size and prefix are
collapsed into one group; groups that meet under a token are filtered by size and by how many tokens they
share; then groups are expanded and their members verified on whole sets.

Groups that pass the filter are joined into clusters, and no link leads out of a cluster. Under a token of many groups pairs are not listed:
such groups go into one cluster as they are. Each distinct set goes once to the task of its cluster, where all pairs are compared by
products of 0/1 matrices; a cluster too large for one task is cut into blocks by size, and pairs of blocks whose sizes allow similarity are compared. What comes
out has a row per set and block, never one per pair: how many documents it links with, and the smallest set connected with it.
What is kept of token counts has a fixed size: a Bloom filter of tokens in several documents and the most frequent tokens.
"""

from __future__ import annotations

from collections.abc import Iterator
from fractions import Fraction
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from subgrid.llm.common import BROADCAST_BYTES, bounded_join, cut, slices, trim
from subgrid.llm.components import components

COMMON, SLICE = 3, 1 << 18
#: Pairs are listed under a token of at most so many groups; clusters are compared in blocks of about so many tokens and sets.
CROWD, BLOCK_TOKENS, BLOCK_SETS = 64, 300_000, 600
#: Fixed sizes of what is known of all tokens: bits of the Bloom filter of those in several documents, and how many of the most frequent ones have their scale known.
SHARED_BITS, KNOWN_TOKENS = 1 << 27, 1 << 19
#: Tokens are ordered by scale, the binary logarithm of their documents, then by hash; those not counted come before this scale.
UNCOUNTED = 5
_RNG = np.random.default_rng(7)
_BYTE = _RNG.integers(1, 1 << 62, 256, np.int64).astype(np.uint64)
_BYTE[65:91] = _BYTE[97:123]
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_BASE = 0x9E3779B97F4A7C15


@lru_cache(2)
def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    inverse = pow(_BASE, -1, 1 << 64)
    return tuple(np.concatenate([[np.uint64(1)], np.cumprod(np.full(n, b, np.uint64), dtype=np.uint64)]) for b in (_BASE, inverse))


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ h >> np.uint64(32)) * np.uint64(0xD6E8FEB86659FD93)
    h = (h ^ h >> np.uint64(29)) * np.uint64(0xBF58476D1CE4E5B9)
    return h ^ h >> np.uint64(32)


def word_hashes(raw: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hash of every word of the documents laid end to end in ``raw``, and the number of words of each."""
    if not len(raw):
        return np.zeros(0, np.uint64), np.zeros(len(starts), np.int64)
    power, inverse = _powers(SLICE * 2 if len(raw) <= SLICE * 2 else len(raw))
    solid = ~_SPACE[raw]
    border = np.zeros(len(raw) + 1, bool)
    border[starts[starts < len(raw)]] = True
    begin = np.flatnonzero(solid & (np.concatenate([[True], ~solid[:-1]]) | border[:-1]))
    stop = np.flatnonzero(solid & (np.concatenate([~solid[1:], [True]]) | np.concatenate([border[1:-1], [True]]))) + 1
    total = np.concatenate([[np.uint64(0)], np.cumsum(_BYTE[raw] * power[: len(raw)], dtype=np.uint64)])
    h = _mix((total[stop] - total[begin]) * inverse[begin] + (stop - begin).astype(np.uint64))
    at = np.searchsorted(begin, np.concatenate([starts, [len(raw)]]))
    return h, np.diff(at)


def _long_text(raw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """As ``word_hashes`` for one text, in pieces cut at white space."""
    parts, at = [], 0
    while at < len(raw):
        end = min(at + SLICE, len(raw))
        if end < len(raw):
            gap = np.flatnonzero(_SPACE[raw[at:end]])
            end = at + int(gap[-1]) + 1 if len(gap) else next((at + i + 1 for i in range(SLICE, len(raw) - at) if _SPACE[raw[at + i]]), len(raw))
        parts.append(word_hashes(raw[at:end], np.array([0]))[0])
        at = end
    h = np.concatenate(parts)
    return h, np.array([len(h)])


def shingle_sets(column: pa.Array, k: int) -> Iterator[np.ndarray]:
    """Sorted distinct shingle hashes of every text of a binary column."""
    bounds = np.frombuffer(column.buffers()[1], np.int32 if pa.types.is_binary(column.type) else np.int64)[column.offset : column.offset + len(column) + 1]
    data = np.frombuffer(column.buffers()[2], np.uint8) if column.buffers()[2] is not None else np.zeros(0, np.uint8)
    place = [np.uint64((0xC2B2AE3D27D4EB4F * (2 * i + 1) ** 5 | 1) & (1 << 64) - 1) for i in range(k)]
    first = 0
    while first < len(column):
        last = first + 1
        while last < len(column) and bounds[last + 1] - bounds[first] <= SLICE:
            last += 1
        raw = data[bounds[first] : bounds[last]]
        h, n = _long_text(raw) if last == first + 1 and len(raw) > SLICE else word_hashes(raw, (bounds[first:last] - bounds[first]).astype(np.int64))
        if len(h) >= k:
            grams = np.zeros(len(h) - k + 1, np.uint64)
            for i in range(k):
                grams += h[i : len(h) - k + 1 + i] * place[i]
            grams = _mix(grams)
        stop = np.cumsum(n)
        for a, b in zip((stop - n).tolist(), stop.tolist(), strict=True):
            if b - a >= k:
                yield np.unique(grams[a : b - k + 1])
            elif b > a:
                yield _mix(np.array([sum(int(x) * int(p) for x, p in zip(h[a:b], place, strict=False)) + (b - a) * 0x1000193 & (1 << 64) - 1], np.uint64))
            else:
                yield np.zeros(0, np.uint64)
        first = last


def _sketch(tokens: np.ndarray, salt: int) -> int:
    """Signed 64-bit hash of a sequence of tokens."""
    order = np.arange(1, len(tokens) + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    return int(_mix(np.array([(_mix(tokens ^ order)).sum(dtype=np.uint64) + np.uint64(len(tokens) * 31 + salt)]))[0].astype(np.int64))


class TokenOrder:
    """Order of tokens: how many documents hold them, as far as that is known, then hash.

    ``known`` tokens (sorted) have a ``scale``; ``shared`` is a bitmap in which every token of several documents has its bit set. Only
    tokens below ``edge`` were counted: of these, tokens without a bit are in one document, and no index needs them.
    """

    def __init__(self, known: np.ndarray, scale: np.ndarray, edge: int, shared: np.ndarray) -> None:
        self.known, self.scale, self.edge, self.shared = known, scale, np.uint64(edge), shared

    def prefix(self, s: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
        """First ``size`` tokens of a sorted set in this order, and those of them that other documents may have."""
        rank = np.full(len(s), UNCOUNTED, np.int8)
        below = int(np.searchsorted(s, self.edge))
        place = s[:below] & np.uint64(len(self.shared) * 64 - 1)
        rank[:below] = self.shared[place >> np.uint64(6)] >> (place & np.uint64(63)) & np.uint64(1)
        if len(self.known):
            at = np.minimum(np.searchsorted(self.known, s[:below]), len(self.known) - 1)
            hit = np.flatnonzero(self.known[at] == s[:below])
            rank[hit] = self.scale[at[hit]]
        order = np.argsort(rank, kind="stable")[:size]
        return s[order], s[order[rank[order] > 0]]


def token_order(raw: DataFrame, k: int, below: float) -> TokenOrder:
    """Count the documents of all tokens in the ``below`` share of the hash range that prefixes mostly come from.

    Any order gives the same result, this one is quick. The driver holds a bitmap of SHARED_BITS and KNOWN_TOKENS tokens at most, whatever
    the corpus' size; the fuller the bitmap, the more tokens of single documents are indexed.
    """
    edge = min(int(below * 2**64), 2**64 - 1)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            sets = [s[: np.searchsorted(s, np.uint64(edge))] for s in shingle_sets(batch.column("raw"), k)]
            token, n = np.unique(np.concatenate(sets), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(token.view(np.int64)), pa.array(n.astype(np.int32))], names=["token", "n"])

    counts = raw.select("raw").mapInArrow(count, "token long, n int").groupBy("token").agg(F.sum("n").alias("n")).where("n > 1")
    counts = cut(counts.select("token", F.floor(F.log2("n")).cast("int").alias("scale")), "frequent")
    sizes = {r["scale"]: r["c"] for r in counts.groupBy("scale").agg(F.count(F.lit(1)).alias("c")).collect()}
    least = next(s for s in range(1, 65) if sum(c for x, c in sizes.items() if x >= s) <= KNOWN_TOKENS)
    found = counts.where(F.col("scale") >= least).select("token", F.col("scale").cast("tinyint").alias("scale")).toArrow()
    token, scale = found.column("token").to_numpy().view(np.uint64), found.column("scale").to_numpy()
    place = F.col("token").bitwiseAND(F.lit(SHARED_BITS - 1))
    words = counts.groupBy(F.shiftright(place, 6).cast("int").alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, CAST(token & 63 AS INT))")).alias("bits")).toArrow()
    shared = np.zeros(SHARED_BITS // 64, np.uint64)
    shared[words.column("word").to_numpy()] = words.column("bits").to_numpy().view(np.uint64)
    order = np.argsort(token)
    return TokenOrder(token[order], (1 + scale + (scale >= UNCOUNTED - 1))[order].astype(np.int8), edge, shared)


def least_common(t: Fraction) -> int:
    """Tokens that prefixes of similar sets share at least: ``COMMON``, or all that the smallest two different sets share that reach ``t``."""
    return COMMON if t == 1 else min(COMMON, -(-t.numerator // (t.denominator - t.numerator)))


def profiles(raw: DataFrame, k: int, t: Fraction, order: TokenOrder) -> DataFrame:
    """One row per document: doc_id, rid, n, node (hash of its set), group (of its size and prefix; null where only equal sets can be similar), prefix (tokens to index; null where this task has given that group's already)."""
    common = least_common(t)
    held = raw.sparkSession.sparkContext.broadcast((order.known, order.scale, int(order.edge), order.shared))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, given = TokenOrder(*held.value), set()
        for batch in slices(batches):
            n, node, group, prefix = [], [], [], []
            for s in shingle_sets(batch.column("raw"), k):
                n.append(len(s))
                node.append(_sketch(s, 1) if len(s) else None)
                least = -(-len(s) * t.numerator // t.denominator)
                if len(s) == least and len(s) * t.denominator // t.numerator == len(s):  # no smaller and no larger set is similar
                    group.append(None)
                    prefix.append(None)
                    continue
                first, indexed = own.prefix(s, len(s) - least + min(common, least))
                group.append(_sketch(first, len(s)))
                prefix.append(None if group[-1] in given else indexed.view(np.int64))
                given.add(group[-1])
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("rid"), pa.array(n, pa.int64()), pa.array(node, pa.int64()), pa.array(group, pa.int64()), pa.array(prefix, pa.list_(pa.int64()))], names=["doc_id", "rid", "n", "node", "group", "prefix"])

    found = raw.mapInArrow(run, f"doc_id {dict(raw.dtypes)['doc_id']}, rid long, n long, node long, `group` long, prefix array<long>")
    found = cut(found, "profiles")
    held.destroy()
    return found


def candidates(postings: DataFrame, t: Fraction) -> DataFrame:
    """(a, b): groups that share at least ``least_common`` indexed tokens and whose sizes allow similarity; of a token of over CROWD groups, a tree of few levels through all of them.

    ``postings``: token, n, group; repeated rows count once.
    """

    def listed(token: np.ndarray, n: np.ndarray, group: np.ndarray) -> Iterator[pa.RecordBatch]:
        start = np.flatnonzero(np.concatenate([[True], token[1:] != token[:-1]]))
        size = np.diff(np.concatenate([start, [len(token)]]))
        inside = np.arange(len(token)) - np.repeat(start, size)
        many = np.repeat(size > CROWD, size)
        i = np.flatnonzero(many & (inside > 0))
        parent = np.where(inside[i] % CROWD > 0, inside[i] % CROWD, np.where(inside[i] % CROWD**2 > 0, inside[i] % CROWD**2, inside[i]))
        yield rows(group[i - parent], group[i], np.full(len(i), COMMON, np.int64))
        at, found, count = np.flatnonzero(~many), [], 0
        for step in range(1, CROWD):
            at = at[at + step < len(token)]
            at = at[(token[at + step] == token[at]) & (n[at] * t.denominator >= n[at + step] * t.numerator)]
            found.append((np.minimum(group[at], group[at + step]), np.maximum(group[at], group[at + step])))
            count += len(at)
            if count > 1_000_000 or not len(at) or step == CROWD - 1:
                pair, shared = np.unique(np.stack([np.concatenate(x) for x in zip(*found, strict=True)], 1).view([("a", np.int64), ("b", np.int64)]).reshape(-1), return_counts=True)
                yield rows(pair["a"].copy(), pair["b"].copy(), shared.astype(np.int64))
                found, count = [], 0
            if not len(at):
                break

    def rows(a: np.ndarray, b: np.ndarray, shared: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b), pa.array(shared)], names=["a", "b", "shared"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        root: tuple[int, int] | None = None  # token and a group of a list that was too long to be held
        parts: list[list[np.ndarray]] = []
        size, limit = 0, 400_000

        def gathered() -> list[np.ndarray]:
            held = [np.concatenate(x) for x in zip(*parts, strict=True)]
            fresh = np.concatenate([[True], (held[0][1:] != held[0][:-1]) | (held[2][1:] != held[2][:-1])])
            return [x[fresh] for x in held]

        def hung_on(now: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
            if root is not None and now[0][0] == root[0]:
                yield rows(np.array([root[1]]), now[2][:1], np.array([COMMON]))

        for batch in batches:
            parts.append([batch.column(c).to_numpy() for c in ("token", "n", "group")])
            size += batch.num_rows
            if size < limit:
                continue
            held = gathered()
            stop = int(np.searchsorted(held[0], held[0][-1]))
            if not stop and len(held[0]) > limit // 2:  # one token's list, longer than what is held: what is here becomes a tree, the rest hangs on to it
                yield from hung_on(held)
                yield from listed(*held)
                root, stop = (int(held[0][-1]), int(held[2][-1])), len(held[0]) - 1
            elif stop:
                now = [x[:stop] for x in held]
                yield from hung_on(now)
                yield from listed(*now)
            parts = [[x[stop:] for x in held]]
            size = len(parts[0][0])
        if size:
            held = gathered()
            yield from hung_on(held)
            yield from listed(*held)

    dealt = postings.repartition("token").sortWithinPartitions("token", "n", "group")
    met = dealt.mapInArrow(run, "a long, b long, shared long").where("a != b")
    return met.groupBy("a", "b").agg(F.sum("shared").alias("shared")).where(F.col("shared") >= least_common(t)).select("a", "b")


def similar(size: np.ndarray, flat: np.ndarray, first: int, t: Fraction) -> np.ndarray:
    """Which of the first ``first`` sets reach the similarity ``t`` with which of the others, or with each other if there are no others.

    ``flat`` has the sets end to end. Pairs under tokens of few sets are counted one by one, the others by products of 0/1 matrices, some thousand tokens at a time.
    """
    token, column, count = np.unique(flat, return_inverse=True, return_counts=True)
    row = np.repeat(np.arange(len(size)), size)
    alone = first == len(size)
    width = first if alone else len(size) - first
    keep = count[column] > 1
    order = np.argsort(column[keep], kind="stable")
    row, column = row[keep][order], (np.cumsum(count > 1) - 1)[column[keep]][order]
    count = count[count > 1]
    inter = np.zeros(first * width, np.int64)
    few = np.flatnonzero((count <= 24)[column]) if len(count) else np.zeros(0, np.int64)
    x, y = row[few], column[few]
    parts, held = [], 0
    for step in range(1, 24):
        i = np.flatnonzero(y[step:] == y[:-step])
        if not len(i):
            break
        a, b = x[i], x[i + step]
        if not alone:
            a, b = a[(a < first) & (b >= first)], b[(a < first) & (b >= first)] - first
        parts.append(a * width + b)
        held += len(a)
        if held > 4_000_000:
            inter += np.bincount(np.concatenate(parts), minlength=len(inter))
            parts, held = [], 0
    if held:
        inter += np.bincount(np.concatenate(parts), minlength=len(inter))
    inter = inter.reshape(first, width)
    dense = np.flatnonzero(count > 24)
    if len(dense):
        many = np.flatnonzero((count > 24)[column])
        x, y = row[many], np.searchsorted(dense, column[many])
        product = np.zeros((first, width), np.float32)
        for start in range(0, len(dense), 4096):
            i, j = np.searchsorted(y, [start, start + 4096])
            m = np.zeros((len(size), min(4096, len(dense) - start)), np.float32)
            m[x[i:j], y[i:j] - start] = 1
            product += m[:first] @ (m if alone else m[first:]).T
        inter += np.rint(product).astype(np.int64)
    union = size[:first, None] + (size if alone else size[first:])[None] - inter
    like = inter * t.denominator >= union * t.numerator
    return np.triu(like, 1) if alone else like


def block_rows(node: np.ndarray, copies: np.ndarray, like: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(node, smallest node connected, documents linked) of the sets of ``similar`` that link with another."""
    first, n = len(like), len(node)
    alone = first == n
    near = like | like.T if alone else np.block([[np.zeros((first, first), bool), like], [like.T, np.zeros((n - first, n - first), bool)]])
    linked = near @ copies
    root = np.full(n, -1)
    order = np.argsort(node, kind="stable")
    for start in order[near.any(1)[order]].tolist():
        if root[start] >= 0:
            continue
        root[start], front = start, np.array([start])
        while len(front):
            front = np.flatnonzero(near[front].any(0) & (root < 0))
            root[front] = start
    some = np.flatnonzero(root >= 0)
    return node[some], node[root[some]], linked[some]


def compared(sets: DataFrame, t: Fraction) -> DataFrame:
    """(node, root, links, whole): for every set and block, the documents it links with there. ``sets``: cluster, i, j, side, node, copies, tokens, whole (the cluster is in one block)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []  # blocks of whole clusters may be compared together: no link leads from one to another
        tokens = 0

        def flush() -> Iterator[pa.RecordBatch]:
            nonlocal held, tokens
            if held:
                held.sort(key=lambda r: r[1])
                node, copies = (np.array([r[c] for r in held], np.int64) for c in (2, 3))
                size = np.array([len(r[4]) for r in held], np.int64)
                first = sum(r[1] == 0 for r in held)
                if first and (first < len(held) or held[0][0][1] == held[0][0][2]):
                    a, b, links = block_rows(node, copies, similar(size, np.concatenate([r[4] for r in held]), first, t))
                    yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b), pa.array(links), pa.array([held[0][5]] * len(a), pa.bool_())], names=["node", "root", "links", "whole"])
            held, tokens = [], 0

        last = None
        for batch in batches:
            lists = batch.column("tokens")
            bounds, flat = np.asarray(lists.offsets), np.asarray(lists.values)
            own = zip(*(batch.column(c).to_pylist() for c in ("cluster", "i", "j", "side", "node", "copies", "whole")), strict=True)
            for at, (cluster, i, j, side, node, copies, whole) in enumerate(own):
                key = (cluster, i, j)
                if last is not None and key != last and (not whole or not held[0][5] or tokens > BLOCK_TOKENS // 2 or len(held) > BLOCK_SETS // 2):
                    yield from flush()
                if key == last and held and held[-1][1:3] == (side, node):
                    continue  # from two tasks
                last = key
                held.append((key, side, node, copies, flat[bounds[at] : bounds[at + 1]].copy(), whole))
                tokens += len(held[-1][4])
        yield from flush()
        trim()

    dealt = sets.repartition("cluster", "i", "j").sortWithinPartitions("whole", "cluster", "i", "j", "side", "node")
    return dealt.mapInArrow(run, "node long, root long, links long, whole boolean")


def placed(nodes: DataFrame, t: Fraction) -> DataFrame:
    """``nodes`` (node, n, cluster, ..) with the blocks in which each is compared: ``at``, an array of (i, j, side), and ``whole``.

    A cluster of more tokens or sets than fit a block is cut along the size of its sets, and sets of one size by their hashes; positions come from a table of how many sets
    of each size a cluster has. Pairs of blocks whose sizes allow similarity are compared.
    """
    weight = F.col("n") + BLOCK_TOKENS // BLOCK_SETS
    cells = cut(nodes.groupBy("cluster", "n").agg(F.sum(weight).alias("w")), "cells")
    big = cut(cells.groupBy("cluster").agg(F.sum("w").alias("total")).where(F.col("total") > BLOCK_TOKENS).select("cluster"), "big")
    one = F.array(F.struct(F.lit(0).cast("long").alias("i"), F.lit(0).cast("long").alias("j"), F.lit(0).alias("side")))
    if big.isEmpty():
        return nodes.withColumns({"at": one, "whole": F.lit(True)})
    along = Window.partitionBy("cluster").orderBy("n").rowsBetween(Window.unboundedPreceding, -1)
    cells = cells.join(big, "cluster", "left_semi").withColumn("before", F.coalesce(F.sum("w").over(along), F.lit(0)))
    share = F.pmod(F.xxhash64("node"), F.lit(1 << 20)) / F.lit(float(1 << 20))
    inside = bounded_join(nodes, cells, ["cluster", "n"], "inner", 48)
    inside = inside.withColumn("block", F.floor((F.col("before") + share * F.col("w")) / BLOCK_TOKENS)).drop("before", "w")
    ends = cut(inside.groupBy("cluster", "block").agg(F.min("n").alias("low"), F.max("n").alias("high")), "ends")
    right = ends.select("cluster", F.col("block").alias("j"), F.col("low").alias("low_j"))
    pairs = ends.join(right, "cluster").where((F.col("block") <= F.col("j")) & (F.col("high") * t.denominator >= F.col("low_j") * t.numerator)).select("cluster", F.col("block").alias("i"), "j")
    sides = F.when(F.col("i") == F.col("j"), F.array(F.struct(F.col("i").alias("block"), F.lit(0).alias("side")))).otherwise(F.array(F.struct(F.col("i").alias("block"), F.lit(0).alias("side")), F.struct(F.col("j").alias("block"), F.lit(1).alias("side"))))
    spread = pairs.withColumn("s", F.explode(sides)).groupBy("cluster", F.col("s.block").alias("block")).agg(F.collect_list(F.struct("i", "j", F.col("s.side").alias("side"))).alias("at"))
    large = inside.join(spread, ["cluster", "block"]).drop("block").withColumn("whole", F.lit(False))
    small = bounded_join(nodes, big, ["cluster"], "left_anti", 16).withColumns({"at": one, "whole": F.lit(True)})
    return small.unionByName(large)


def _same(doc_id: Column, rid: Column, other_id: Column, other_rid: Column) -> Column:
    return doc_id.eqNullSafe(other_id) & (rid == other_rid)


def linked(docs: DataFrame, k: int, t: Fraction) -> tuple[DataFrame, DataFrame]:
    """Profiles of all documents, and (node, first, links) of the sets that link with another document.

    ``first`` is the first row of the component (the smallest doc_id, then hash of the text; rows without doc_id last), ``links`` how many documents a document with that set links with.
    """
    raw_ = F.coalesce(F.col("text").cast("string"), F.lit(""))
    raw = docs.select("doc_id", F.xxhash64(raw_).alias("rid"), raw_.cast("binary").alias("raw"))
    known = profiles(raw, k, t, token_order(raw, k, min(1.0, 1.5 * float(1 - t) + 0.01)))
    edges = cut(candidates(known.select(F.explode("prefix").alias("token"), "n", "group"), t), "edges", 20_000)
    # equal sets are one node, nodes with one size and prefix are one group, and groups that may be similar one cluster
    row = F.struct(F.col("doc_id").isNull().alias("without"), "doc_id", "rid")
    nodes = known.where("node IS NOT NULL").groupBy("node").agg(F.first("n").alias("n"), F.first("group").alias("group"), F.count(F.lit(1)).alias("copies"), F.min(row).alias("first"))
    nodes = cut(nodes, "nodes")
    crowded = nodes.where("`group` IS NOT NULL").groupBy("group").agg(F.count(F.lit(1)).alias("c")).where("c > 1").select(F.col("group").alias("node"), F.col("group").alias("component"))
    clusters = cut(components(edges, tidy=True).unionByName(crowded).groupBy(F.col("node").alias("group")).agg(F.min("component").alias("cluster")), "clusters")
    inside = cut(bounded_join(nodes.select("node", "n", "group", "copies", "first"), clusters, ["group"], "inner", 24).drop("group"), "inside")
    wanted = placed(inside, t).select(F.col("first.doc_id").alias("w_id"), F.col("first.rid").alias("w_rid"), "node", "copies", "cluster", "at", "whole")
    wanted = cut(wanted, "wanted")

    def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        given: set[int] = set()
        for batch in slices(batches, 200):
            out: list[list] = [[] for _ in range(7)]
            tokens = []
            for s, *place in zip(shingle_sets(batch.column("raw"), k), *(batch.column(c).to_pylist() for c in ("node", "copies", "cluster", "at", "whole")), strict=True):
                node, copies, cluster, at, one = place
                if node in given or not len(s) or _sketch(s, 1) != node:
                    continue
                given.add(node)
                for x in at:
                    for column, value in zip(out, (cluster, x["i"], x["j"], x["side"], node, copies, one), strict=True):
                        column.append(value)
                    tokens.append(s.view(np.int64))
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.bool_()]
            yield pa.RecordBatch.from_arrays([*(pa.array(c, x) for c, x in zip(out, kinds, strict=True)), pa.array(tokens, pa.list_(pa.int64()))], names=["cluster", "i", "j", "side", "node", "copies", "whole", "tokens"])

    n, n_places = wanted.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.size("at")), F.lit(0))).first()
    side = F.broadcast(wanted) if n * 64 + n_places * 24 <= BROADCAST_BYTES else wanted
    fetched = raw.join(side, _same(raw["doc_id"], raw["rid"], wanted["w_id"], wanted["w_rid"])).select("raw", "node", "copies", "cluster", "at", "whole")
    sets = fetched.mapInArrow(whole, "cluster long, i long, j long, side int, node long, copies long, whole boolean, tokens array<long>")
    found = cut(compared(sets, t), "compared")
    joined = found.where("whole").select("node", F.col("root").alias("component"))
    parted = found.where(~F.col("whole"))
    if not parted.isEmpty():
        joined = joined.unionByName(components(parted.select(F.col("node").alias("a"), F.col("root").alias("b"))))
    links = found.groupBy("node").agg(F.sum("links").alias("others"))
    labels = cut(joined.join(links, "node"), "labels")
    # what each set has in common with others: components of more than one document
    stats = bounded_join(nodes.select("node", "copies", "first"), labels, ["node"], "left", 32).where("copies > 1 OR component IS NOT NULL")
    stats = stats.withColumns({"component": F.coalesce("component", "node"), "links": F.coalesce("others", F.lit(0)) + F.col("copies") - 1}).drop("others")
    heads = stats.groupBy("component").agg(F.min("first").alias("first"))
    return known, cut(stats.select("node", "component", "links").join(heads, "component").select("node", "first", "links"), "answer")


def near_duplicates(docs: DataFrame, k: int = 5, threshold: Fraction | str = "0.8") -> DataFrame:
    """One row per row of ``docs``: doc_id, n_shingles, component_id (smallest doc_id reachable over links), n_links (documents that it links with).

    Two documents link when the Jaccard similarity of their sets of k-word shingles reaches ``threshold``. Whole texts; with fewer
    than k words the whole sequence is the one shingle; texts without words have no set and link with nothing. Null doc_ids take
    part and are never the smallest (a component of them alone has a null id). Repeated rows are equal
    documents. Empty table: no rows. Other columns are ignored.
    """
    known, answer = linked(docs, k, _checked(threshold))
    full = bounded_join(known.select("doc_id", "n", "node"), answer.select("node", F.col("first.doc_id").alias("low"), "links"), ["node"], "left", 32)
    return full.select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("low", "doc_id").alias("component_id"), F.coalesce("links", F.lit(0)).cast("long").alias("n_links"))


def one_of_each(docs: DataFrame, k: int = 5, threshold: Fraction | str = "0.8") -> DataFrame:
    """``docs`` with one row of each component: the smallest doc_id, of equal doc_ids the smallest hash of the text; rows without doc_id come last.

    Rows are judged one by one, also where several have one doc_id. Of rows equal in doc_id and text one stays. Texts without words (or null) stay. Empty table: no rows. Columns may have any names.
    """
    known, answer = linked(docs, k, _checked(threshold))
    told = bounded_join(known.where("node IS NOT NULL").select("doc_id", "rid", "node"), answer.select("node", "first"), ["node"], "inner", 48)
    first = _same(F.col("doc_id"), F.col("rid"), F.col("first.doc_id"), F.col("first.rid"))
    told = cut(told.groupBy(F.col("doc_id").alias("__id"), F.col("rid").alias("__rid")).agg(F.max(first).alias("stays"), F.count(F.lit(1)).alias("n")).where("NOT stays OR n > 1"), "told")
    rid = F.xxhash64(F.coalesce(docs["text"].cast("string"), F.lit("")))
    gone, twice = told.where("NOT stays").select("__id", "__rid"), told.where("stays").select("__id", "__rid")
    gone = F.broadcast(gone) if gone.count() * 24 <= 32 << 20 else gone
    kept = docs.join(gone, _same(docs["doc_id"], rid, gone["__id"], gone["__rid"]), "left_anti")
    if twice.isEmpty():
        return kept
    rid = F.xxhash64(F.coalesce(kept["text"].cast("string"), F.lit("")))
    same = _same(kept["doc_id"], rid, twice["__id"], twice["__rid"])
    return kept.join(twice, same, "left_anti").unionByName(kept.join(twice, same, "left_semi").dropDuplicates(["doc_id", "text"]))


def _checked(threshold: Fraction | str) -> Fraction:
    t = Fraction(threshold)
    if not 0 < t <= 1:
        raise ValueError(f"threshold {threshold}")
    return t


def op8_jaccard_join(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"), 3, "0.9")


ORACLE = """
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
g AS (SELECT DISTINCT doc_id, array_to_string(w[p:p + 2], ' ') AS s FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 2, 1) + 1)) AS p FROM d WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id),
c AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS inter FROM g a JOIN g b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY a.doc_id, b.doc_id),
l AS (SELECT a, b FROM c JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * inter >= 90 * (x.n + y.n - inter)),
e AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
r(a, b) AS (SELECT DISTINCT a, a FROM e UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a),
low AS (SELECT a, min(b) AS m FROM r GROUP BY a),
k AS (SELECT a, count(*) AS links FROM e GROUP BY a)
SELECT d.doc_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_shingles, coalesce(low.m, d.doc_id) AS component_id, CAST(coalesce(links, 0) AS BIGINT) AS n_links
FROM d LEFT JOIN n ON n.doc_id = d.doc_id LEFT JOIN low ON low.a = d.doc_id LEFT JOIN k ON k.a = d.doc_id
"""
