"""Op 3. Jaccard self-join of n-gram sets with prefix trees; links are exact, pairs of copies are never spelled out.

1. A first read counts how often shingles occur, in 2^20 hashed counters; a shingle's counter gives its frequency class. The
   global order of shingles is (class, hash), rare first. Any order gives the same links; this one keeps common passages
   out of the prefixes.
2. A second read makes every text its sorted set, the set's fingerprint and its prefix (the first n - ceil(0.85 n) + 1
   shingles; two sets that link share one of them). Equal sets fall together by fingerprint, pre-aggregated; from here on only
   one document of each class counts.
3. Classes meet by prefix shingle. A pair counts in the group of its first common shingle, where all that stands before
   the shingle is lost to the overlap: what is left from there on is a member's cap in the group. A member that no other member
   can reach under the caps leaves the group. No cap says anything of shingles outside the prefixes, so no link is lost. Groups of
   the same members are one group. Shingles that the counters show to be far above the average are counted first, and the rows of
   large groups are salted. A sketch of each set, the parity of its shingles in BITS cells or, for large sets, as many as half its
   shingles, differs from another's in no more cells than the sets have shingles apart, so members that share a passage and little else leave
   the group too.
4. Every group is joined by prefix trees: its whole sets are stored, and each traverses what is stored, sharing the overlap of common
   prefixes and leaving a subtree when overlap plus remaining lengths cannot reach the threshold or all of it is in the
   set's own component. What a traversal reaches is a link; a task gives one link for each two components it joins, never the pairs of
   a group. A group of more than BLOCK rows is dealt out as pairs of blocks of at most BLOCK rows.
5. Before that, groups of more than SMALL members are thinned: in rounds, all members meet one pivot only, so a group of m near
   copies costs m comparisons and not m copies of sets for each shingle. Caps and sketches drop pairs that cannot link; the others are
   verified on whole sets. Links give components; members that can reach no other component then leave their groups.

Sets are read from the texts again where they are needed (a Bloom filter of fixed size picks the rows), as that costs
less than to shuffle them all.

Shingles are 64-bit hashes. A class has a number of its own, so rows that share a doc_id but not the text, and rows without a doc_id,
are joined like all others; a component's id is its least doc_id that is not null, or null. Null, empty or white text: no shingles,
n_shingles 0, its own component. Fewer words than the width: one shingle of all words. Repeated rows fall together. Empty table: empty
result. Extra columns are ignored.
"""

from __future__ import annotations

import bisect
import hashlib
import zlib
from array import array
from collections.abc import Iterator, Sequence

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import Scratch, load, small_batches
from .components import connected

WIDTH = 4
PERCENT = 85
CELLS = 1 << 20
PART = 1 << 14
BLOOM_WORDS = 1 << 20
BLOOM_PROBES = 3
BATCH_WORDS = 2_000_000
#: Rows of an Arrow batch: a set of a long text takes a hundred times the room of most.
ROWS = 2000
#: Rows up to which a group, or a block of one, is stored in one tree.
BLOCK = 1000
#: Rounds of pivots, and members above which a group has them.
ROUNDS = 2
SMALL = 4
#: Rows of a group up to which caps are compared; a larger group keeps all its rows.
GROUP = 4096
#: Cells of a sketch, at least; a power of two.
BITS = 1024
#: A counter of so many times the average may hide a large group.
OFTEN = 16


def hashes(text: str | None, width: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the shingles."""
    words = text.encode("utf-8", "surrogatepass").lower().split() if text else []
    if not words:
        return np.zeros(0, np.uint64)
    w = pd.util.hash_array(np.array(words, dtype=object), categorize=False)
    n = min(width, len(w))
    h = np.full(len(w) - n + 1, n, np.uint64)
    with np.errstate(over="ignore"):
        for j in range(n):
            h = (h ^ w[j : len(w) - n + 1 + j]) * np.uint64(0x9E3779B97F4A7C15)
            h ^= h >> np.uint64(29)
        h *= np.uint64(0xBF58476D1CE4E5B9)
        h ^= h >> np.uint64(32)
    return np.unique(h)


def frequency_class(sums):
    return np.minimum(127, np.log2(sums + 1.0) * 4)


def counters(docs: DataFrame, width: int) -> tuple[bytes, int]:
    """Frequency classes of the hashed counters (CELLS bytes, whatever the input), and the class from which groups may be large."""

    def tally(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums, waiting, n = np.zeros(CELLS, np.int64), [], 0
        for batch in batches:
            for t in batch.column("text"):
                waiting.append(hashes(t.as_py(), width))
                n += len(waiting[-1])
                if n > BATCH_WORDS:
                    sums += np.bincount((np.concatenate(waiting) & np.uint64(CELLS - 1)).astype(np.int64), minlength=CELLS)
                    waiting, n = [], 0
        if waiting:
            sums += np.bincount((np.concatenate(waiting) & np.uint64(CELLS - 1)).astype(np.int64), minlength=CELLS)
        at = list(range(0, CELLS, PART))
        task = TaskContext.get().partitionId()
        yield pa.RecordBatch.from_arrays([pa.array([task // 256] * len(at), pa.int32()), pa.array([a // PART for a in at], pa.int32()), pa.array([zlib.compress(sums[a : a + PART].tobytes(), 1) for a in at], pa.binary())], names=["task", "part", "sums"])

    def add(key: tuple, table: pa.Table) -> pa.Table:
        total = np.zeros(PART, np.int64)
        for b in table.column("sums"):
            total += np.frombuffer(zlib.decompress(b.as_py()), np.int64)
        return pa.table({"task": pa.array([0], pa.int32()), "part": table.column("part").slice(0, 1).combine_chunks(), "sums": pa.array([zlib.compress(total.tobytes(), 1)], pa.binary())})

    shape = "task int, part int, sums binary"
    rows = docs.select("text").mapInArrow(tally, shape).groupBy("task", "part").applyInArrow(add, shape).groupBy("part").applyInArrow(add, shape)
    out, total = np.zeros(CELLS, np.uint8), 0
    for r in rows.collect():  # CELLS / PART rows of PART numbers
        sums = np.frombuffer(zlib.decompress(bytes(r["sums"])), np.int64)
        total += int(sums.sum())
        out[r["part"] * PART : (r["part"] + 1) * PART] = frequency_class(sums)
    return out.tobytes(), int(frequency_class(max(GROUP, OFTEN * total / CELLS)))


def tokens(text: str | None, width: int, classes: np.ndarray) -> np.ndarray:
    """The set in global order: class in the top byte, hash below."""
    h = hashes(text, width)
    out = (classes[(h & np.uint64(CELLS - 1)).astype(np.int64)].astype(np.uint64) << np.uint64(56)) | (h >> np.uint64(8))
    return np.unique(out.astype(np.int64))


def prefix_size(n: int, percent: int) -> int:
    return n - (percent * n + 99) // 100 + 1


def fingerprint(toks: np.ndarray) -> bytes | None:
    return hashlib.md5(toks.tobytes(), usedforsecurity=False).digest() if len(toks) else None


def sketch(toks: np.ndarray) -> np.ndarray:
    """Parities of the shingles that fall in each cell, 64 to a number; cells grow with the set in powers of two."""
    bits = max(BITS, 1 << (len(toks) // 2).bit_length())
    return np.packbits(np.bincount(toks & (bits - 1), minlength=bits).astype(np.uint8) & 1).view(np.int64)


def folded(cells: np.ndarray, words: int) -> np.ndarray:
    """The sketch that fewer cells would have given."""
    return np.bitwise_xor.reduce(cells.reshape(-1, words), axis=0) if len(cells) > words else cells


def keyed(docs: DataFrame) -> DataFrame:
    """doc_id (as long), text, key: the hash of both."""
    doc_id = F.col("doc_id").cast("long")
    return docs.select(doc_id.alias("doc_id"), "text", F.xxhash64(doc_id, F.col("text")).alias("key"))


def nodes(docs: DataFrame, classes, width: int, percent: int) -> DataFrame:
    """doc_id, key, n, fp, prefix, sketch of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = np.frombuffer(classes.value, np.uint8)
        for batch in batches:
            n, fp, prefix, sketches = [], [], [], []
            for t in batch.column("text"):
                x = tokens(t.as_py(), width, table)
                n.append(len(x))
                fp.append(fingerprint(x))
                prefix.append(x[: prefix_size(len(x), percent)] if len(x) else None)
                sketches.append(sketch(x) if len(x) else None)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("key"), pa.array(n, pa.int64()), pa.array(fp, pa.binary()), pa.array(prefix, pa.list_(pa.int64())), pa.array(sketches, pa.list_(pa.int64()))], names=["doc_id", "key", "n", "fp", "prefix", "sketch"])

    return docs.mapInArrow(run, "doc_id long, key long, n long, fp binary, prefix array<long>, sketch array<long>")


def bloom(keys: DataFrame) -> bytes:
    """Bits of the keys, BLOOM_WORDS longs, whatever the input."""
    probe = [F.xxhash64("key", F.lit(j)) for j in range(BLOOM_PROBES)]
    rows = keys.select(F.explode(F.array(*probe)).alias("h")).select(F.pmod("h", F.lit(BLOOM_WORDS)).cast("int").alias("w"), F.expr("shiftleft(1L, cast(pmod(shiftrightunsigned(h, 32), 64) as int))").alias("bit"))
    got = rows.groupBy("w").agg(F.bit_or("bit").alias("bits")).toArrow()
    out = np.zeros(BLOOM_WORDS, np.int64)
    out[got.column("w").to_numpy()] = got.column("bits").to_numpy()
    return out.tobytes()


def sets_of(docs: DataFrame, heads: DataFrame, classes, width: int) -> DataFrame:
    """id, toks: whole sets of the classes in heads (id, key, fp)."""
    bits = docs.sparkSession.sparkContext.broadcast(bloom(heads))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table, words = np.frombuffer(classes.value, np.uint8), np.frombuffer(bits.value, np.int64)
        for batch in batches:
            hit = np.ones(len(batch), bool)
            for j in range(BLOOM_PROBES):
                h = batch.column(f"h{j}").to_numpy()
                hit &= (words[np.mod(h, BLOOM_WORDS)] >> ((h.view(np.uint64) >> np.uint64(32)) & np.uint64(63)).astype(np.int64)) & 1 == 1
            rows = pa.array(np.flatnonzero(hit))
            toks = [tokens(t.as_py(), width, table) for t in batch.column("text").take(rows)]
            yield pa.RecordBatch.from_arrays([batch.column("key").take(rows), pa.array([fingerprint(x) for x in toks], pa.binary()), pa.array(toks, pa.list_(pa.int64()))], names=["key", "fp", "toks"])

    rows = docs.select("key", "text", *[F.xxhash64("key", F.lit(j)).alias(f"h{j}") for j in range(BLOOM_PROBES)])
    # repeated rows of one document have the same key and set
    return rows.mapInArrow(run, "key long, fp binary, toks array<long>").join(heads.select("id", "key", "fp"), ["key", "fp"]).dropDuplicates(["key", "fp"]).select("id", "toks")


def verified(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """pairs (a, b) whose whole sets are similar enough."""
    left, right = sets.select(F.col("id").alias("a"), F.col("toks").alias("ta")), sets.select(F.col("id").alias("b"), F.col("toks").alias("tb"))
    both = pairs.join(right, "b").join(left, "a").withColumn("o", F.size(F.array_intersect("ta", "tb")))
    return both.where(F.col("o") * 100 >= percent * (F.size("ta") + F.size("tb") - F.col("o"))).select("a", "b").distinct()


def fits(n: Column, m: Column, percent: int) -> Column:
    return F.least(n, m) * 100 >= F.greatest(n, m) * percent


def enough(o: int, n: int, m: int, percent: int) -> bool:
    return (100 + percent) * o >= percent * (n + m)


def reachable(cap: Column, n: Column, other_cap: Column, other_n: Column, percent: int) -> Column:
    return (F.least(cap, other_cap) * (100 + percent) >= (n + other_n) * percent) & fits(n, other_n, percent)


def alike(sketch: Column, n: Column, other: Column, other_n: Column, percent: int) -> Column:
    """Whether two sketches leave room for a link; those of unequal length are not compared here."""
    apart = F.aggregate(F.zip_with(sketch, other, lambda x, y: F.bit_count(x.bitwiseXOR(y))), F.lit(0), lambda a, b: a + b)
    return F.when(F.size(sketch) == F.size(other), apart * (100 + percent) <= (n + other_n) * (100 - percent)).otherwise(True)


def alive(rows: DataFrame, percent: int) -> DataFrame:
    """rows (token, salt, id, n, cap, size) that another row of the token can reach under the caps, and k, how many those are; of a token with more than GROUP rows (size) all.

    Where there is a sketch it must be near enough, where there is a comp it must differ.
    """
    more = [c for c in ("sketch", "comp") if c in rows.columns]
    names = ["token", "id", "n", "cap", *more]

    def mark(table: pa.Table) -> np.ndarray:
        token, n, cap = (table.column(c).to_numpy() for c in ("token", "n", "cap"))
        if "sketch" in more:
            own = [x.values.to_numpy() for x in table.column("sketch")]
            words = BITS // 64
            sketches, wide = np.array([folded(x, words) for x in own]), np.array([len(x) > words for x in own])
        comp = table.column("comp").to_numpy() if "comp" in more else None
        out, at, d = np.zeros(len(token), bool), np.arange(len(token)), 1
        while len(at := at[at + d < len(token)]):  # rows with one d places on in their group
            at = at[token[at] == token[at + d]]
            at = at[n[at] * 100 >= n[at + d] * percent]  # larger ones further on are out of reach
            ok = at[~(out[at] & out[at + d])]
            ok = ok[np.minimum(cap[ok], cap[ok + d]) * (100 + percent) >= (n[ok] + n[ok + d]) * percent]
            if comp is not None:
                ok = ok[comp[ok] != comp[ok + d]]
            if "sketch" in more and len(ok):
                apart = np.bitwise_count((sketches[ok] ^ sketches[ok + d]).view(np.uint64)).sum(axis=1, dtype=np.int64)
                for i in np.flatnonzero(wide[ok] & wide[ok + d]):
                    x, y = own[ok[i]], own[ok[i] + d]
                    words = min(len(x), len(y))
                    apart[i] = np.bitwise_count((folded(x, words) ^ folded(y, words)).view(np.uint64)).sum(dtype=np.int64)
                ok = ok[apart * (100 + percent) <= (n[ok] + n[ok + d]) * (100 - percent)]
            out[ok] = out[ok + d] = True
            d += 1
        return out

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: pa.Table | None = None
        for batch in batches:
            large = pa.array(batch.column("size").to_numpy() > GROUP)
            whole = batch.filter(large)
            yield from kept(pa.Table.from_batches([whole]), whole.column("size"))
            table = pa.Table.from_batches([batch.filter(pc.invert(large))])
            if held is not None:
                table = pa.concat_tables([held, table]).combine_chunks()
            if not table.num_rows:
                continue
            token = table.column("token").to_numpy()
            cut = int(np.searchsorted(token, token[-1], "left"))
            done, held = table.slice(0, cut), table.slice(cut)  # at most GROUP rows are held
            yield from emit(done)
        if held is not None:
            yield from emit(held)

    def emit(table: pa.Table) -> Iterator[pa.RecordBatch]:
        if table.num_rows:
            table = table.filter(pa.array(mark(table)))
            token = table.column("token").to_numpy()  # sorted
            yield from kept(table, pa.array(np.searchsorted(token, token, "right") - np.searchsorted(token, token, "left"), pa.int64()))

    def kept(table: pa.Table, k: pa.Array) -> Iterator[pa.RecordBatch]:
        yield from table.select(names).append_column("k", k).combine_chunks().to_batches()

    shape = ", ".join(f"{n} {t}" for n, t in {"token": "long", "id": "long", "n": "long", "cap": "long", "sketch": "array<long>", "comp": "long"}.items() if n in names)
    return rows.repartition("token", "salt").sortWithinPartitions("token", "salt", "n").mapInArrow(run, f"{shape}, k long")


def salted(k: str) -> Column:
    """Deals rows of large groups out; they are not compared with their neighbours."""
    return F.when(F.col(k) > GROUP, F.pmod(F.xxhash64("id"), F.ceil(F.col(k) / GROUP))).otherwise(0).cast("int")


def once(rows: DataFrame) -> DataFrame:
    """Groups of the same members once, under their first shingle: token, id, n, cap and what is there besides, k (members)."""
    sums = rows.groupBy("token").agg(F.count("*").alias("k"), F.expr("bit_xor(xxhash64(id))").alias("x"), F.expr("bit_xor(xxhash64(id, 1))").alias("y")).where("k > 1")
    return rows.drop("k").join(sums.groupBy("k", "x", "y").agg(F.min("token").alias("token")).select("token", "k"), "token")


def met(members: DataFrame, hot: int, percent: int) -> DataFrame:
    """members (token, id, n, cap) that may link with another of their token; hot: frequency class from which a token's rows are counted ahead, and salted."""
    line = F.lit(min(hot << 56, (1 << 63) - 1))
    often = members.where(F.col("token") >= line)
    sizes = often.groupBy("token").agg(F.count("*").alias("known")).where("known > 1")
    rows = members.where(F.col("token") < line).withColumn("known", F.lit(None).cast("long")).withColumn("salt", F.lit(0)).unionByName(often.join(sizes, "token").withColumn("salt", salted("known")))
    size = F.coalesce("known", F.count("*").over(Window.partitionBy("token", "salt")))
    return alive(rows.withColumn("size", size).where("size > 1").select("token", "salt", "id", "n", "cap", "size"), percent)


class Components:
    """Components that a task has joined."""

    def __init__(self):
        self.up: dict[int, int] = {}

    def of(self, x: int) -> int:
        up = self.up
        while (y := up.get(x, x)) != x:
            up[x] = x = up.get(y, y)
        return x

    def join(self, x: int, y: int) -> bool:
        x, y = self.of(x), self.of(y)
        if x != y:
            self.up[max(x, y)] = min(x, y)
        return x != y


class Trie:
    """Prefix tree of globally ordered sets that all hold the shingle `token`; a path grows only as far as two share it.

    A node: children by shingle, then of its subtree the least and greatest set size and the component (None if mixed), and
    the sets that end here. A child may be a leaf instead: (set, place of its rest, n, comp, ident). A pair belongs to the tree
    of its first common shingle, so one that meets before `token` is left to another tree.
    """

    def __init__(self, token: int, percent: int, comps: Components):
        self.token, self.percent, self.of = token, percent, comps.of
        self.root = self._node()

    @staticmethod
    def _node() -> list:
        return [{}, 1 << 60, 0, (), []]

    def _note(self, node: list, n: int, comp: int) -> None:
        node[1], node[2] = min(node[1], n), max(node[2], n)
        if node[3] == ():
            node[3] = comp
        elif node[3] is not None and self.of(node[3]) != self.of(comp):
            node[3] = None

    def add(self, toks: Sequence[int], n: int, comp: int, ident: int) -> None:
        node = self.root
        for at, head in enumerate(toks, 1):
            self._note(node, n, comp)
            child = node[0].get(head)
            if child is None:
                node[0][head] = (toks, at, n, comp, ident)
                return
            if isinstance(child, tuple):
                inner = node[0][head] = self._node()
                other, place, m, c, i = child
                self._note(inner, m, c)
                if place < len(other):
                    inner[0][other[place]] = (other, place + 1, m, c, i)
                else:
                    inner[4].append((m, c, i))
                child = inner
            node = child
        self._note(node, n, comp)
        node[4].append((n, comp, ident))

    def search(self, toks: Sequence[int], n: int, comp: int) -> Iterator[tuple[int, int]]:
        """(ident, component) of sets of other components that link with the set and first meet it at `token`. Components may be joined meanwhile."""
        of, percent, token, size = self.of, self.percent, self.token, len(toks)
        least, mine, own = -(-n * percent // 100), set(toks), of(comp)
        stack = [(self.root, 0, 0, 0)]  # node, its depth, overlap, shingles of the set passed
        while stack:
            node, depth, o, j = stack.pop()
            if node[3] is not None and (node[3] == () or of(node[3]) == own):
                continue
            if node[1] * percent > 100 * n or node[2] < least or not enough(o + min(node[2] - depth, n - j), max(node[1], least), n, percent):
                continue
            comps = set()
            for m, c, ident in node[4]:
                if of(c) != own and enough(o, m, n, percent):
                    yield ident, c
                    own = of(comp)
                comps.add(of(c))
            hits = []
            for t, child in node[0].items():
                leaf = isinstance(child, tuple)
                c = child[3]
                if c is not None:
                    c = of(c)
                comps.add(c)
                if c is not None and c == own:
                    continue
                k = bisect.bisect_left(toks, t, j)
                hit = k < size and toks[k] == t
                if hit and t < token:
                    continue
                if not leaf:
                    (hits if hit else stack).append((child, depth + 1, o + hit, k + hit))
                    continue
                other, place, m, _, ident = child
                if m * percent > 100 * n or m < least or not enough(o + hit + min(m - place, n - k - hit), m, n, percent):
                    continue
                same = mine.intersection(other[place:])
                if enough(o + hit + len(same), m, n, percent) and not (same and min(same) < token):
                    yield ident, c
                    own = of(comp)
            stack += hits  # the most alike come first
            if node[3] is None and len(comps) == 1 and None not in comps:
                node[3] = comps.pop()


def across(groups: DataFrame, percent: int) -> DataFrame:
    """groups (token, i, j, role, id, n, comp, toks): links (a, b) that join the components. Role 0: stored only; 1: searched, then stored; 2: searched only."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, trie, comps = None, None, Components()
        for batch in batches:
            a, b = [], []
            sets = batch.column("toks")
            ends, flat = sets.offsets.to_numpy(), sets.values.to_numpy()
            for r, (token, i, j, role, ident, n, comp) in enumerate(zip(*(batch.column(c).to_pylist() for c in ("token", "i", "j", "role", "id", "n", "comp")), strict=True)):
                if (token, i, j) != key:
                    key, trie = (token, i, j), Trie(token, percent, comps)
                toks = array("q", flat[ends[r] : ends[r + 1]].tobytes())
                for other, c in trie.search(toks, n, comp) if role else ():
                    if comps.join(comp, c):
                        a.append(max(ident, other))
                        b.append(min(ident, other))
                if role < 2:
                    trie.add(toks, n, comp, ident)
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

    return groups.repartition("token", "i", "j").sortWithinPartitions("token", "i", "j", "role").mapInArrow(run, "a long, b long")


def dealt(held: DataFrame) -> DataFrame:
    """held (token, id, n, comp) of groups that hold several components, with i, j and role.

    Members outside the largest component are stored, in blocks; every block meets itself, the later blocks and the largest component, in slices.
    """
    sums = held.groupBy("token", "comp").agg(F.count("*").alias("k"))
    mixed = sums.groupBy("token").agg(F.count("*").alias("comps"), F.max(F.struct("k", "comp")).alias("top"), F.sum("k").alias("k")).where("comps > 1")
    small = F.col("k") <= BLOCK
    mixed = mixed.select("token", F.col("top.comp").alias("top"), F.when(small, 1).otherwise(F.greatest(F.lit(1), F.ceil((F.col("k") - F.col("top.k")) / BLOCK))).cast("int").alias("p"), F.when(small, 0).otherwise(F.ceil(F.col("top.k") / BLOCK)).cast("int").alias("q"))

    def place(i, j, role: Column) -> Column:
        return F.struct(i.cast("int").alias("i"), j.cast("int").alias("j"), role.cast("int").alias("role"))

    b = F.pmod(F.xxhash64("id"), F.col("p")).cast("int")
    stored = F.transform(F.sequence(F.lit(0), F.col("p") + F.col("q") - 1), lambda x: place(F.least(x, b), F.greatest(x, b), F.when(x < b, 2).when(x == b, 1).otherwise(0)))
    after = F.when(F.col("q") > 0, F.col("p") + F.pmod(F.xxhash64("id", F.lit(1)), F.greatest("q", F.lit(1)))).otherwise(0)
    asking = F.transform(F.sequence(F.lit(0), F.col("p") - 1), lambda i: place(i, after, F.lit(2)))
    rows = held.join(mixed, "token").select("token", "id", "n", "comp", F.explode(F.when(F.col("comp") != F.col("top"), stored).otherwise(asking)).alias("x"))
    return rows.select("token", "x.*", "id", "n", "comp")


def _held(groups: DataFrame, comps: DataFrame | None) -> DataFrame:
    if comps is None:
        return groups.withColumn("comp", F.col("id"))
    return groups.join(comps.withColumnRenamed("node", "id"), "id", "left").withColumn("comp", F.coalesce("comp", "id"))


def thinned(groups: DataFrame, sets: DataFrame, s: Scratch, percent: int) -> DataFrame | None:
    """node, comp after the rounds of pivots; None if no group needs them."""
    large, comps = groups.where(F.col("k") > SMALL), None
    for r in range(ROUNDS if large.limit(1).count() else 0):
        held = _held(large, comps)
        # a pivot of the round for each group that holds several components
        pivots = held.groupBy("token").agg(F.min(F.struct(F.xxhash64("id", F.lit(r)).alias("h"), "id", "n", "cap", "sketch", "comp")).alias("p"), F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo < hi").select("token", "p")
        near = reachable(F.col("cap"), F.col("n"), F.col("p.cap"), F.col("p.n"), percent) & alike(F.col("sketch"), F.col("n"), F.col("p.sketch"), F.col("p.n"), percent)
        stars = held.join(pivots, "token").where((F.col("comp") != F.col("p.comp")) & near)
        stars = stars.select(F.greatest("id", "p.id").alias("a"), F.least("id", "p.id").alias("b")).distinct()
        found = verified(stars, sets, percent)  # run once, where the components write their edges
        links = found if comps is None else comps.select(F.col("node").alias("a"), F.col("comp").alias("b")).unionByName(found)
        comps = s.cut(connected(links, s, f"star{r}_"), f"comps{r}")
        s.sweep()
    return comps


def similar(docs: DataFrame, width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """doc_id, key, n_shingles, component_id, class_id (least doc_id with the same set) and first_key of every row. key is the hash of id and text; first_key that of
    the component's first row by (doc_id, nulls last, key)."""
    with small_batches(docs.sparkSession, ROWS):
        return _similar(docs, width, percent)


def _similar(docs: DataFrame, width: int, percent: int) -> DataFrame:
    spark = docs.sparkSession
    s = Scratch(spark)
    docs = keyed(docs)
    table, hot = counters(docs, width)
    classes = spark.sparkContext.broadcast(table)
    rows = s.cut(nodes(docs, classes, width, percent), "nodes")
    order = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "key")
    first = rows.where("n > 0").groupBy("fp").agg(F.min(F.struct(order.alias("o"), "n", "prefix", "sketch")).alias("x"))
    # numbers that differ between classes; they hold once written
    reps = s.cut(first.select("fp", F.monotonically_increasing_id().alias("id"), "x.o.doc_id", "x.o.key", "x.n", "x.prefix", "x.sketch"), "reps")
    rows = s.cut(rows.select("doc_id", "key", "n", "fp"), "rows")
    s.drop("nodes")
    s.sweep()

    members = reps.select(F.posexplode("prefix").alias("pos", "token"), "id", "n").select("token", "id", "n", (F.col("n") - F.col("pos")).alias("cap"))
    live = s.cut(met(members, hot, percent), "live")
    s.sweep()
    drawn = once(live).join(reps.select("id", "sketch"), "id")
    groups = s.cut(once(alive(drawn.withColumn("salt", salted("k")).withColumnRenamed("k", "size"), percent)), "groups")
    s.drop("live")
    s.sweep()
    heads = s.cut(reps.select("id", "doc_id", "key", "fp").join(groups.select("id").distinct(), "id", "left_semi"), "heads")
    sets = s.cut(sets_of(docs, heads, classes, width), "sets")
    s.sweep()
    comps = thinned(groups, sets, s, percent)
    rest = alive(_held(groups, comps).withColumn("salt", salted("k")).withColumnRenamed("k", "size"), percent).drop("k", "sketch", "cap")
    late = across(dealt(s.cut(rest, "rest")).join(sets, "id"), percent)
    links = late if comps is None else late.unionByName(comps.select(F.col("node").alias("a"), F.col("comp").alias("b")))
    closed = connected(links, s, "all").withColumnRenamed("node", "id")
    least = closed.join(heads.select("id", "doc_id", "key"), "id").groupBy("comp").agg(F.min(order).alias("o"))
    closed = s.cut(closed.join(least, "comp").select("id", F.col("o.doc_id").alias("__doc"), F.col("o.key").alias("__key")), "closed")
    s.drop("groups", "heads", "sets", "rest", *(f"comps{r}" for r in range(ROUNDS)))
    s.sweep()

    named = reps.select("fp", "id", F.col("doc_id").alias("class_id"), F.col("key").alias("class_key")).join(closed, "id", "left")
    named = named.select("fp", "class_id", F.when(F.col("__key").isNull(), F.col("class_id")).otherwise(F.col("__doc")).alias("component_id"), F.coalesce("__key", "class_key").alias("first_key"))
    done = rows.where("n > 0").join(named, "fp").select("doc_id", "key", F.col("n").alias("n_shingles"), "component_id", "class_id", "first_key")
    empty = rows.where("n = 0").select("doc_id", "key", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id"), F.col("doc_id").alias("class_id"), F.col("key").alias("first_key"))
    return done.unionByName(empty)


def op3_prefix_tree_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return similar(load(spark, sf_dir, "documents")).select("doc_id", "n_shingles", "component_id")


OP3_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws FROM documents),
s AS MATERIALIZED (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 4 THEN [array_to_string(ws, ' ')]
         ELSE list_transform(range(1, CAST(len(ws) - 2 AS BIGINT)), lambda k: array_to_string(ws[k:k + 3], ' ')) END) AS g FROM w),
n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS MATERIALIZED (
  SELECT a.doc_id AS a, b.doc_id AS b FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id JOIN n na ON na.doc_id = a.doc_id JOIN n nb ON nb.doc_id = b.doc_id
  GROUP BY a.doc_id, b.doc_id HAVING 100 * count(*) >= 85 * (max(na.n) + max(nb.n) - count(*))),
r(doc_id, c) AS (SELECT doc_id, doc_id FROM documents UNION SELECT p.b, r.c FROM r JOIN p ON p.a = r.doc_id)
SELECT w.doc_id, coalesce(n.n, 0) AS n_shingles, min(r.c) AS component_id FROM w LEFT JOIN n USING (doc_id) JOIN r USING (doc_id) GROUP BY w.doc_id, n.n
"""
