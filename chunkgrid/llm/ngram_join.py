"""N-gram Jaccard join: subsets of small sets, inverted lists of large ones, the boundary by cost.

A document is the set of its word n-grams, as 64-bit hashes. Documents with one set are one node.

Two sets that link share at least a number of n-grams that follows from their sizes. Small (light) sets
list their subsets of each such number: sets that meet in a subset link, and linking each to the smallest
set of the subset's bucket connects all, so no pair is listed. Large (heavy) sets put a prefix, under one
order of all n-grams, into inverted lists; two linked sets meet in some list.

Lists are scanned twice, in bounded memory, long ones by pairs of blocks. The first scan has sketches only:
it keeps the entries that have any partner in their list which sizes, positions and parity sketches allow. Lists of
what is left whose leader (smallest member) is the same, or in whose leader's lists that leader leads, then form one
group, so that documents which share many lists travel to one place once, with their texts; there shared
n-grams are counted exactly. A pair that fails never becomes a row, and of the pairs that link only those
that connect something do.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from . import common
from .components import components
from .wordhash import mixed, word_hashes

SKETCH = 256
#: Sets up to this size can be light, and only those with at most twice as many subsets as n-grams, so that rows stay in proportion.
LIGHT_MOST = 40
#: What an entry of an inverted list costs, in rows of subsets: it travels three times, once with its sketch.
ENTRY_COST = 6
#: n-grams in this many prefixes are frequent and come last in the order; of them so many are told apart at most.
FREQUENT, FREQUENT_MOST = 128, 1 << 16
#: Members, and n-grams of members, that a block of a group holds, about; a larger group is scanned by pairs of blocks.
BLOCK, TOGETHER = 8192, 1 << 21
#: Rows and n-grams that a task takes up before it scans the whole groups among them.
ROWS, GRAMS = 10_000, 1 << 20
#: Documents whose n-grams a task holds at once.
SLICE = 256
#: The bitmap of wanted documents has about 16 bits for each, and this many (32 MB) at most: past that more sets travel.
NODE_BITS_MOST = 28

_A, _B = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


@dataclass(frozen=True)
class Rule:
    """Links: den * shared >= num * union, over n-grams of words."""

    words: int = 3
    num: int = 90
    den: int = 100

    def shared(self, a, b):  # noqa: ANN001, ANN201
        """The least number of shared n-grams with which sizes a and b link; for numbers and arrays."""
        return -(-self.num * (a + b) // (self.num + self.den))

    def least(self, a):  # noqa: ANN001, ANN201
        """The smallest partner of size a."""
        return -(-self.num * a // self.den)

    def most(self, a: int) -> int:
        return self.den * a // self.num

    def prefix(self, a):  # noqa: ANN001, ANN201
        """So many n-grams of a set, first in the order, meet those of any partner."""
        return a - self.shared(a, self.least(a)) + 1

    def subset_sizes(self, a: int) -> list[int]:
        """What a partner of any size that links can share with a set of size a."""
        return sorted({self.shared(a, b) for b in range(self.least(a), self.most(a) + 1) if self.shared(a, b) <= min(a, b)})

    def subsets(self, a: int) -> int:
        return sum(math.comb(a, c) for c in self.subset_sizes(a))


def shingle_sets(texts: pa.Array, words: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct hashes of each text's word n-grams, one after the other, and where each text's begin.

    A text with fewer words is one n-gram of them all; null and empty texts have none.
    """
    flat, begins = [], [0]
    for hashes, offsets in word_hashes(texts):
        found, at = _shingled(hashes, offsets, words)
        flat.append(found)
        begins.extend((at[1:] + begins[-1]).tolist())
    return (np.concatenate(flat) if flat else np.zeros(0, np.uint64)), np.array(begins, dtype=np.int64)


def _shingled(h: np.ndarray, offsets: np.ndarray, words: int) -> tuple[np.ndarray, np.ndarray]:
    counts = np.diff(offsets)
    whole = np.repeat(np.arange(len(counts)), counts)
    grams, of = np.zeros(0, np.uint64), np.zeros(0, np.int64)
    if len(h) >= words:
        n = len(h) - words + 1
        inside = whole[:n] == whole[words - 1 :]
        out = np.full(n, np.uint64(words))
        for k in range(words):
            out = mixed(out ^ h[k : k + n], _A)
        grams, of = mixed(out, _B)[inside], whole[:n][inside]
    short = np.flatnonzero((counts > 0) & (counts < words))
    if len(short):
        one = np.empty(len(short), np.uint64)
        for i, d in enumerate(short):
            x = np.full(1, np.uint64(counts[d]))
            for k in range(counts[d]):
                x = mixed(x ^ h[offsets[d] + k], _A)
            one[i] = mixed(x, _B)[0]
        grams, of = np.concatenate([grams, one]), np.concatenate([of, short])
        order = np.argsort(of, kind="stable")
        grams, of = grams[order], of[order]
    begins = np.zeros(len(counts) + 1, np.int64)
    np.cumsum(np.bincount(of, minlength=len(counts)), out=begins[1:])
    for a, b in zip(begins[:-1].tolist(), begins[1:].tolist(), strict=True):
        grams[a:b].sort()
    if len(grams):
        keep = np.r_[True, (grams[1:] != grams[:-1]) | (of[1:] != of[:-1])]
        grams, of = grams[keep], of[keep]
        np.cumsum(np.bincount(of, minlength=len(counts)), out=begins[1:])
    return grams, begins


def shingles(text: str | None, words: int) -> np.ndarray:
    """Sorted distinct hashes of the word n-grams of one text."""
    return shingle_sets(pa.array([text], pa.string()), words)[0]


def _sketches(flat: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Parity of the n-grams that fall on each bit, a row of bytes for each set."""
    bit = np.repeat(np.arange(len(sizes)), sizes) * SKETCH + ((flat >> np.uint64(7)).astype(np.int64) & (SKETCH - 1))
    odd = (np.bincount(bit, minlength=len(sizes) * SKETCH) & 1).astype(np.uint8)
    return np.packbits(odd.reshape(-1, SKETCH), axis=1)


def _wide(s: np.ndarray, rule: Rule) -> bytes | None:
    """A sketch that sets of this size don't fill: four bits at least for each n-gram that linked sets may differ in.

    None where the narrow one does. Halves of a longer one, xored, are the shorter one.
    """
    bits = 1 << max(0, 4 * 2 * int(len(s) - rule.shared(len(s), len(s))) - 1).bit_length()
    if bits <= SKETCH:
        return None
    odd = np.bincount((s >> np.uint64(7)).astype(np.int64) & (bits - 1), minlength=bits) & 1
    return np.packbits(odd.astype(np.uint8)).tobytes()


def _least_difference(a: bytes, b: bytes) -> int:
    x, y = (np.frombuffer(v, dtype=np.uint8) for v in sorted((a, b), key=len))
    if len(x) < len(y):
        y = np.bitwise_xor.reduce(y.reshape(-1, len(x)), axis=0)
    return int(np.bitwise_count(x ^ y).sum())


def _sums(values: np.ndarray, begins: np.ndarray) -> np.ndarray:
    """Sums, modulo 2**64, of the stretches between begins; empty ones are 0."""
    with np.errstate(over="ignore"):
        run = np.concatenate([np.zeros(1, np.uint64), np.cumsum(values, dtype=np.uint64)])
        return run[begins[1:]] - run[begins[:-1]]


def _signatures(flat: np.ndarray, begins: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return _sums(mixed(flat, _A), begins).view(np.int64), _sums(mixed(flat ^ _B, _B), begins).view(np.int64)


def _lists(flat: np.ndarray, begins: np.ndarray, counts: np.ndarray) -> pa.Array:
    """The first counts of each stretch as a list."""
    sizes = np.diff(begins)
    at = np.arange(len(flat)) - np.repeat(begins[:-1], sizes)
    offsets = np.zeros(len(sizes) + 1, np.int32)
    np.cumsum(counts, out=offsets[1:])
    return pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(flat[at < np.repeat(counts, sizes)].view(np.int64), pa.int64()))


def _slices(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for k in range(0, batch.num_rows, SLICE):
            yield batch.slice(k, SLICE)


SETS = "doc_id long, n long, sig_a long, sig_b long, sketch binary, wide binary, prefix array<long>, small array<long>"
ENTRIES = "gram long, node long, tag int, n int, at int"


def sets_of(docs: DataFrame, rule: Rule) -> DataFrame:
    """Each document's size, two hashes of its set, sketches, prefix and, if it is small, whole set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in _slices(batches):
            flat, begins = shingle_sets(part["text"], rule.words)
            n = np.diff(begins)
            a, b = _signatures(flat, begins)
            narrow = _sketches(flat, n)
            wide = [_wide(flat[begins[k] : begins[k + 1]], rule) if n[k] > SKETCH else None for k in range(len(n))]
            yield pa.RecordBatch.from_arrays(
                [part["doc_id"].cast(pa.int64()), pa.array(n), pa.array(a), pa.array(b), pa.array([x.tobytes() for x in narrow], pa.binary()), pa.array(wide, pa.binary()),
                 _lists(flat, begins, np.where(n > 0, rule.prefix(n), 0)), _lists(flat, begins, np.where(n <= LIGHT_MOST, n, 0))],
                ["doc_id", "n", "sig_a", "sig_b", "sketch", "wide", "prefix", "small"],
            )

    return docs.select("doc_id", "text").mapInArrow(common.lean(run), SETS)


def tag_of(sig: np.ndarray) -> np.ndarray:
    """Tells the sets of rows with one doc_id apart; where it doesn't, the exact count does."""
    return (sig & 0x7FFF).astype(np.int32)


class _Among:
    """Whether a doc_id is among some, by a bitmap that is sent to the tasks; a few others, which have its bit, come along."""

    def __init__(self, ids: DataFrame) -> None:
        bits = min(NODE_BITS_MOST, max(16, int(16 * ids.count()).bit_length()))
        self.sent = ids.sparkSession.sparkContext.broadcast(common.bitmap_of(ids.select(F.xxhash64("node").alias("h")), "h", bits))

    def rows(self, batch: pa.RecordBatch) -> pa.RecordBatch:
        """batch has the hash of its doc_id in _h, which goes."""
        keep = common.in_bitmap(self.sent.value, batch["_h"].to_numpy().view(np.uint64))
        return batch.filter(pa.array(keep)).drop_columns(["_h"])


def _hashed(docs: DataFrame, *names: str) -> DataFrame:
    return docs.where("doc_id is not null").select("doc_id", *names, F.xxhash64("doc_id").alias("_h"))


def entries_of(docs: DataFrame, nodes: DataFrame, rule: Rule, frequent: np.ndarray, least: int) -> DataFrame:
    """The prefix of the set of at least that size of each document in nodes: an entry for each n-gram, with its place. Frequent ones come last."""
    among = _Among(nodes)
    sent = docs.sparkSession.sparkContext.broadcast(frequent)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        often = sent.value
        for part in _slices(among.rows(b) for b in batches):
            flat, begins = shingle_sets(part["text"], rule.words)
            n = np.diff(begins)
            of = np.repeat(np.arange(len(n)), n)
            count = np.where(n >= max(least, 1), rule.prefix(n), 0)
            if len(often):
                late = often[np.minimum(np.searchsorted(often, flat), len(often) - 1)] == flat
                touched = np.bincount(of[late], minlength=len(n)) > 0
                rows = touched[of]
                flat = flat.copy()
                flat[rows] = flat[rows][np.lexsort((flat[rows], late[rows], of[rows]))]
            at = np.arange(len(flat)) - begins[of]
            keep = at < count[of]
            sig = _signatures(flat, begins)[0]
            columns = [pa.array(flat[keep].view(np.int64)), part["doc_id"].cast(pa.int64()).take(pa.array(of[keep])), pa.array(tag_of(sig)[of[keep]]), pa.array(n[of[keep]].astype(np.int32)), pa.array(at[keep].astype(np.int32))]
            yield pa.RecordBatch.from_arrays(columns, [x.split()[0] for x in ENTRIES.split(", ")])

    return _hashed(docs, "text").mapInArrow(common.lean(run), ENTRIES)


def boundary(sizes: dict[int, int], rule: Rule, length: float) -> int:
    """The largest light size: where listing subsets costs least against scanning lists of the mean length.

    Costs are rows made: a light set makes its subsets; a heavy one makes its prefix, meets length others
    in each list and has its n-grams sent for the exact count about once.
    """
    best, best_cost = 0, None
    for x in range(LIGHT_MOST + 1):
        if x and rule.subsets(x) > 2 * x:
            break
        cost = 0.0
        for n, count in sizes.items():
            if 0 < n <= x:
                cost += count * rule.subsets(n)
            if n >= rule.least(x + 1):
                cost += count * (rule.prefix(n) * (ENTRY_COST + length) + n / 8)
        if best_cost is None or cost < best_cost:
            best, best_cost = x, cost
    return best


def light_links(nodes: DataFrame, rule: Rule, most: int) -> DataFrame:
    """a, b: links that connect all light sets which link; nodes: node, n, small."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[tuple[np.ndarray, ...]] = []
            for node, small in zip(batch["node"].to_pylist(), batch["small"].to_pylist(), strict=True):
                s = np.array(small, dtype=np.int64).view(np.uint64)
                a, b = mixed(s, _A), mixed(s ^ _B, _B)
                for c in rule.subset_sizes(len(s)):
                    gone = np.array(list(combinations(range(len(s)), len(s) - c)), dtype=np.int64).reshape(math.comb(len(s), c), len(s) - c)
                    with np.errstate(over="ignore"):
                        ka, kb = a.sum(dtype=np.uint64) - a[gone].sum(axis=1, dtype=np.uint64), b.sum(dtype=np.uint64) - b[gone].sum(axis=1, dtype=np.uint64)
                    out.append((ka.view(np.int64), kb.view(np.int64), np.full(len(ka), c), np.full(len(ka), node), np.full(len(ka), len(s))))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x), pa.int64()) for x in zip(*out, strict=True)], ["ka", "kb", "c", "node", "n"])

    subsets = nodes.where((F.col("n") > 0) & (F.col("n") <= most)).select("node", "small").mapInArrow(common.lean(run), "ka long, kb long, c long, node long, n long")
    smallest = subsets.groupBy("ka", "kb", "c").agg(F.min(F.struct("n", "node")).alias("m"), F.count("*").alias("held")).where("held > 1").drop("held")
    met = subsets.join(smallest, ["ka", "kb", "c"]).where(F.col("node") != F.col("m.node"))
    return met.where((rule.num + rule.den) * F.col("c") >= rule.num * (F.col("n") + F.col("m.n"))).select(F.col("m.node").alias("a"), F.col("node").alias("b")).distinct()


def met_by_size(entries: DataFrame, rule: Rule) -> DataFrame:
    """Entries whose list has a partner of a size that can link: the next smaller or the next larger one would be it.

    A list streams through in the order of sizes; of it only the last row is held.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: pa.Table | None = None
        before = False  # whether the row held has met the one ahead of it

        for batch in batches:
            if not batch.num_rows:
                continue
            rows = pa.Table.from_batches([batch]) if held is None else pa.concat_tables([held, pa.Table.from_batches([batch])])
            gram, n = rows["gram"].to_numpy(), rows["n"].to_numpy().astype(np.int64)
            meets = (gram[1:] == gram[:-1]) & (rule.den * n[:-1] >= rule.num * n[1:])
            keep = np.r_[meets, False] | np.r_[before, meets]
            before = bool(meets[-1]) if len(meets) else before
            held = rows.slice(len(n) - 1)
            yield from rows.slice(0, len(n) - 1).filter(pa.array(keep[:-1])).combine_chunks().to_batches()
        if held is not None and before:
            yield from held.combine_chunks().to_batches()

    return entries.repartition("gram").sortWithinPartitions("gram", "n").mapInArrow(common.lean(run), ENTRIES)


def _dealt(rows: DataFrame, key: str, sized: DataFrame, by: str) -> DataFrame:
    """rows with p, q, side: what sized (of, blocks) names goes to each pair of blocks, the rest to one."""
    told = rows.join(sized.where("blocks > 1"), F.col(key) == F.col("of"), "left").withColumn("blocks", F.coalesce("blocks", F.lit(1)))
    placed = told.withColumn("mine", F.pmod(F.xxhash64(by), F.col("blocks")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    sides = [F.least("mine", "other").alias("p"), F.greatest("mine", "other").alias("q"), (F.col("mine") > F.col("other")).cast("int").alias("side")]
    return placed.select(*rows.columns, *sides)


def grouped_lists(entries: DataFrame) -> DataFrame:
    """Members of groups of lists, dealt to pairs of blocks: grp, node, tag, n, grams, at, p, q, side.

    A list is led by its smallest member; its group is the least leader of its leader's lists, so that a pair
    which meets in several lists mostly meets in one group.
    """
    lists = entries.groupBy("gram").agg(F.min("node").alias("leader")).withColumnRenamed("gram", "l_gram")
    led = common.materialise(entries.join(lists, F.col("gram") == F.col("l_gram")).drop("l_gram"), "led")
    least = led.groupBy(F.col("node").alias("l_node")).agg(F.min("leader").alias("grp"))
    members = led.join(least, F.col("leader") == F.col("l_node")).groupBy("grp", "node", "tag", "n").agg(F.collect_list("gram").alias("grams"), F.collect_list("at").alias("at"))
    members = common.materialise(members, "members")
    sized = members.groupBy(F.col("grp").alias("of")).agg(F.greatest(F.ceil(F.count("*") / BLOCK), F.ceil(F.sum("n") / TOGETHER)).cast("int").alias("blocks"))
    return _dealt(members, "grp", sized, "node")


@dataclass
class _Held:
    """Rows of whole groups, as arrays: what a scan compares."""

    unit: np.ndarray
    cross: np.ndarray
    side: np.ndarray
    n: np.ndarray
    sketch: np.ndarray
    wide: list[bytes | None]
    node: np.ndarray
    key: np.ndarray
    row: np.ndarray
    at: np.ndarray

    @staticmethod
    def _unit(rows: pa.Table, key: str) -> tuple[np.ndarray, np.ndarray]:
        cols = [rows[c].to_numpy() for c in (key, "p", "q")]
        change = np.logical_or.reduce([np.diff(c) != 0 for c in cols])
        return np.cumsum(np.r_[True, change]) - 1, cols[1] != cols[2]

    @staticmethod
    def of_lists(rows: pa.Table) -> _Held:
        """Rows of entries with sketches: each list, or pair of blocks of it, is one unit."""
        unit, cross = _Held._unit(rows, "gram")
        n = rows["n"].to_numpy().astype(np.int64)
        sketch = np.frombuffer(b"".join(rows["sketch"].to_pylist()), dtype=np.uint64).reshape(-1, SKETCH // 64)
        order = np.lexsort((n, unit))
        return _Held(unit, cross, rows["side"].to_numpy(), n, sketch, rows["wide"].to_pylist(), rows["node"].to_numpy(), unit[order], order, rows["at"].to_numpy().astype(np.int64)[order])

    @staticmethod
    def of_groups(rows: pa.Table, flat: np.ndarray, begins: np.ndarray, rule: Rule) -> _Held:
        """Rows of members with their sets."""
        unit, cross = _Held._unit(rows, "grp")
        n = np.diff(begins)
        sketch = _sketches(flat, n).view(np.uint64)
        wide = [_wide(flat[begins[k] : begins[k + 1]], rule) if n[k] > SKETCH else None for k in range(len(n))]
        held = _Held(unit, cross, rows["side"].to_numpy(), n, sketch, wide, rows["node"].to_numpy(), *(np.zeros(0, np.int64),) * 3)
        grams, at = rows["grams"].combine_chunks(), rows["at"].combine_chunks()
        held._keyed(grams.flatten().to_numpy(), np.repeat(np.arange(len(unit)), grams.value_lengths().to_numpy()), at.flatten().to_numpy().astype(np.int64))
        return held

    def _keyed(self, gram: np.ndarray, row: np.ndarray, at: np.ndarray) -> None:
        """Compare list by list, or every member of a unit with every other where that is fewer pairs."""
        order = np.lexsort((self.n[row], gram, self.unit[row]))
        gram, row, at = gram[order], row[order], at[order]
        of = self.unit[row]
        new = np.r_[True, (np.diff(gram) != 0) | (np.diff(of) != 0)]
        key = np.cumsum(new) - 1
        length = np.bincount(key).astype(float)
        units = int(self.unit[-1]) + 1
        by_list = np.bincount(of[new], weights=length * (length - 1) / 2, minlength=units)
        size = np.bincount(self.unit, minlength=units).astype(float)
        dense = size * (size - 1) / 2 <= by_list
        listed = ~dense[of] & (length[key] > 1)
        all_rows = np.flatnonzero(dense[self.unit])
        all_rows = all_rows[np.lexsort((self.n[all_rows], self.unit[all_rows]))]
        self.key = np.concatenate([key[listed], len(length) + self.unit[all_rows]])
        self.row = np.concatenate([row[listed], all_rows])
        # a place of -1: no list was asked, so its position says nothing
        self.at = np.concatenate([at[listed], np.full(len(all_rows), -1)])

    def pairs(self, rule: Rule, wanted: Callable[[np.ndarray, np.ndarray], np.ndarray]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Pairs of rows that wanted() asks for and that size, position and sketches allow."""
        key, row, at, n = self.key, self.row, self.at, self.n
        left, step = np.arange(len(key)), 0
        while True:
            step += 1
            left = left[left + step < len(key)]
            left = left[key[left] == key[left + step]]
            # members are in the order of their sizes: what is too large stays so
            left = left[rule.den * n[row[left]] >= rule.num * n[row[left + step]]]
            if not len(left):
                return
            i, j = row[left], row[left + step]
            keep = wanted(i, j) & (~self.cross[i] | (self.side[i] != self.side[j]))
            i, j, x, y = i[keep], j[keep], at[left[keep]], at[left[keep] + step]
            need = rule.shared(n[i], n[j])
            keep = (x < 0) | (1 + np.minimum(n[i] - 1 - x, n[j] - 1 - y) + np.minimum(x, y) >= need)
            i, j, most = i[keep], j[keep], (n[i] + n[j] - 2 * need)[keep]
            keep = np.bitwise_count(self.sketch[i] ^ self.sketch[j]).sum(axis=1, dtype=np.int64) <= most
            i, j, most = i[keep], j[keep], most[keep]
            keep = np.ones(len(i), dtype=bool)
            for k in np.flatnonzero((n[i] > SKETCH) & (n[j] > SKETCH)).tolist():
                a, b = self.wide[i[k]], self.wide[j[k]]
                keep[k] = a is None or b is None or _least_difference(a, b) <= most[k]
            if keep.any():
                yield i[keep], j[keep]


class _Roots:
    """Which nodes are connected; both ends' roots come vectorised, links one by one."""

    def __init__(self, node: np.ndarray) -> None:
        self.names, self.of = np.unique(node, return_inverse=True)
        self.up = np.arange(len(self.names))

    def apart(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        return self.up[self.of[i]] != self.up[self.of[j]]

    def join(self, i: np.ndarray, j: np.ndarray) -> None:
        """Links the pairs in turn; a root is the smallest of its nodes."""
        up: dict[int, int] = {}

        def top(x: int) -> int:
            while x in up:
                x = up[x]
            return x

        for x, y in zip(self.up[self.of[i]].tolist(), self.up[self.of[j]].tolist(), strict=True):
            x, y = top(x), top(y)
            if x != y:
                up[max(x, y)] = min(x, y)
        if up:
            final = np.arange(len(self.names))
            for x in sorted(up):
                final[x] = final[up[x]]
            self.up = final[self.up]


class _Exact:
    """Counts what pairs of rows share, from their sorted sets."""

    def __init__(self, flat: np.ndarray, begins: np.ndarray) -> None:
        self.flat, self.begins = flat, begins
        self.dense: np.ndarray | None = None

    def shared(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        flat, begins, out = self.flat, self.begins, np.zeros(len(i), dtype=np.int64)
        firsts, at, count = np.unique(i, return_index=True, return_counts=True) if (i[1:] >= i[:-1]).all() else (None, None, None)
        if firsts is None or len(i) < 4 * len(firsts):
            for k, (x, y) in enumerate(zip(i.tolist(), j.tolist(), strict=True)):
                a, b = flat[begins[x] : begins[x + 1]], flat[begins[y] : begins[y + 1]]
                out[k] = np.count_nonzero(b[np.minimum(np.searchsorted(b, a), len(b) - 1)] == a)
            return out
        if self.dense is None:  # many partners for one row: its n-grams are marked and theirs looked up
            names, self.dense = np.unique(flat, return_inverse=True)
            self.mark = np.zeros(len(names), dtype=bool)
        for x, start, partners in zip(firsts.tolist(), at.tolist(), count.tolist(), strict=True):
            own = self.dense[begins[x] : begins[x + 1]]
            self.mark[own] = True
            for k in range(start, start + partners):
                out[k] = np.count_nonzero(self.mark[self.dense[begins[j[k]] : begins[j[k] + 1]]])
            self.mark[own] = False
        return out


def _units(batches: Iterator[pa.RecordBatch], key: str, weigh: bool) -> Iterator[pa.Table]:
    """Tables of whole units (key, p, q), of about ROWS rows (and GRAMS n-grams, where these are weighed), or one unit."""
    held: list[pa.RecordBatch] = []
    rows = grams = 0

    def cut(table: pa.Table) -> int:
        of, p, q = (table[c].to_numpy() for c in (key, "p", "q"))
        return len(of) - int(((of == of[-1]) & (p == p[-1]) & (q == q[-1])).sum())

    for batch in batches:
        for k in range(0, batch.num_rows, 2048):
            part = batch.slice(k, 2048)
            held.append(part)
            rows += part.num_rows
            grams += int(part["n"].to_numpy().sum()) if weigh else 0
            if rows < ROWS and grams < GRAMS:
                continue
            table = pa.Table.from_batches(held)
            at = cut(table)
            if at:
                yield table.slice(0, at)
            rest = table.slice(at).combine_chunks()
            held, rows = rest.to_batches(), rest.num_rows
            grams = int(rest["n"].to_numpy().sum()) if weigh else 0
    if rows:
        yield pa.Table.from_batches(held)


def met_by_sketch(entries: DataFrame, sketches: DataFrame, rule: Rule) -> DataFrame:
    """Entries whose list has a partner that sizes, positions and sketches allow: one row an entry, never one a pair.

    sketches: s_node, s_tag, sketch, wide.
    """
    sized = entries.groupBy(F.col("gram").alias("of")).agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("blocks"))
    told = entries.join(sketches, (F.col("node") == F.col("s_node")) & (F.col("tag") == F.col("s_tag"))).drop("s_node", "s_tag")
    names = ["gram", "node", "tag", "n", "at"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in _units(batches, "gram", False):
            held = _Held.of_lists(table)
            found = np.zeros(len(held.unit), dtype=bool)
            for i, j in held.pairs(rule, lambda i, j: ~(found[i] & found[j])):  # noqa: B023
                found[i] = found[j] = True
            if found.any():
                yield from table.select(names).filter(pa.array(found)).combine_chunks().to_batches()

    dealt = _dealt(told, "gram", sized, "node").repartition("gram", "p", "q").sortWithinPartitions("gram", "p", "q", "n")
    return dealt.mapInArrow(common.lean(run), ENTRIES).distinct()


def exact_links(members: DataFrame, texts: DataFrame, rule: Rule) -> DataFrame:
    """a, b: what links in each group, by the exact count, as links to its smallest member; texts: w_doc, w_tag, text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in _units(batches, "grp", True):
            flat, begins = shingle_sets(table["text"].combine_chunks(), rule.words)
            held, exact = _Held.of_groups(table, flat, begins, rule), _Exact(flat, begins)
            roots = _Roots(held.node)
            waiting: list[tuple[np.ndarray, np.ndarray]] = []
            most = 256

            def count() -> None:
                i, j = (np.concatenate(x) for x in zip(*waiting, strict=True))  # noqa: B023
                waiting.clear()  # noqa: B023
                keep = roots.apart(i, j)  # noqa: B023
                i, j = i[keep], j[keep]
                order = np.lexsort((j, i))
                i, j = i[order], j[order]
                if len(i):
                    keep = np.r_[True, (np.diff(i) != 0) | (np.diff(j) != 0)]
                    i, j = i[keep], j[keep]
                    sure = exact.shared(i, j) >= rule.shared(held.n[i], held.n[j])  # noqa: B023
                    roots.join(i[sure], j[sure])  # noqa: B023

            for pair in held.pairs(rule, roots.apart):
                waiting.append(pair)
                if sum(len(i) for i, _ in waiting) >= most:
                    count()
                    most = min(2 * most, 1 << 16)
            if waiting:
                count()
            # what links is told as a star around its smallest member, so that components are found in few rounds
            far = np.flatnonzero(roots.up != np.arange(len(roots.up)))
            if len(far):
                yield pa.RecordBatch.from_arrays([pa.array(roots.names[roots.up[far]], pa.int64()), pa.array(roots.names[far], pa.int64())], ["a", "b"])

    sent = members.join(texts, (F.col("node") == F.col("w_doc")) & (F.col("tag") == F.col("w_tag"))).drop("w_doc", "w_tag")
    dealt = sent.repartition("grp", "p", "q").sortWithinPartitions("grp", "p", "q", "node")
    return dealt.mapInArrow(common.lean(run), "a long, b long")


def tagged_texts(docs: DataFrame, nodes: DataFrame, rule: Rule) -> DataFrame:
    """w_doc, w_tag, text of the documents in nodes."""
    among = _Among(nodes)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in _slices(among.rows(b) for b in batches):
            tags = tag_of(_signatures(*shingle_sets(part["text"], rule.words))[0])
            yield pa.RecordBatch.from_arrays([part["doc_id"].cast(pa.int64()), pa.array(tags), part["text"]], ["w_doc", "w_tag", "text"])

    return _hashed(docs, "text").mapInArrow(common.lean(run), "w_doc long, w_tag int, text string")


def heavy_links(docs: DataFrame, sets: DataFrame, nodes: DataFrame, rule: Rule, frequent: np.ndarray, least: int, repeated: bool = True) -> DataFrame:
    """a, b: links that connect all sets of at least this size which link, as stars.

    nodes: node, the documents that stand for the distinct sets; repeated: whether a doc_id may stand in more
    than one row of docs: then one row of each (doc_id, set) is sent.
    """
    once = (lambda f, *names: f.dropDuplicates(list(names))) if repeated else (lambda f, *names: f)
    entries = once(entries_of(docs, nodes, rule, frequent, least), "gram", "node", "tag")
    entries = common.materialise(met_by_size(entries, rule), "entries")
    sketches = sets.where(F.col("n") >= least).select(F.col("doc_id").alias("s_node"), F.col("sig_a").bitwiseAND(F.lit(0x7FFF)).cast("int").alias("s_tag"), "sketch", "wide")
    likely = common.materialise(met_by_sketch(entries, once(sketches, "s_node", "s_tag", "sketch"), rule), "likely")
    common.drop_table(entries)
    members = grouped_lists(likely)
    texts = once(tagged_texts(docs, likely.select("node").distinct(), rule), "w_doc", "w_tag", "text")
    return common.materialise(exact_links(members, texts, rule), "links")


def link_components(docs: DataFrame, rule: Rule = Rule()) -> DataFrame:  # noqa: B008
    """doc_id, n_shingles, component_id (the smallest doc_id reachable by links) of every row of docs.

    Null and empty texts have no n-grams and link with nothing; equal sets are one node before the join;
    rows that share a doc_id share its component when any of them links; a null doc_id links with nothing.
    """
    sets = common.materialise(sets_of(docs, rule), "sets")
    named = common.materialise(sets.where("n > 0 and doc_id is not null").groupBy("sig_a", "sig_b", "n").agg(F.min("doc_id").alias("node")), "named")
    repeated = not sets.groupBy("doc_id").count().where("doc_id is not null and count > 1").isEmpty()
    seen = Observation("lists")
    among = _Among(named)
    prefixes = _hashed(sets, "prefix").mapInArrow(common.lean(lambda batches: (among.rows(b) for b in batches)), "doc_id long, prefix array<long>")
    grams = prefixes.select(F.explode("prefix").alias("gram")).groupBy("gram").agg(F.count("*").alias("held"))
    often = common.materialise(grams.observe(seen, F.sum(F.when(F.col("held") < FREQUENT, F.col("held"))).alias("entries"), F.sum(F.when(F.col("held") < FREQUENT, F.col("held") * F.col("held"))).alias("squares")).where(F.col("held") >= FREQUENT), "frequent")
    frequent = np.sort(np.array([r.gram for r in often.orderBy(F.col("held").desc(), "gram").limit(FREQUENT_MOST).collect()], dtype=np.int64).view(np.uint64))
    sizes = {r.n: r["count"] for r in named.where(F.col("n") <= rule.most(LIGHT_MOST)).groupBy("n").count().collect()}
    light = boundary(sizes, rule, (seen.get["squares"] or 0) / max(seen.get["entries"] or 0, 1) - 1)
    links = heavy_links(docs, sets, named.select("node"), rule, frequent, rule.least(light + 1), repeated)
    keys = named.select(F.col("sig_a").alias("k_a"), F.col("sig_b").alias("k_b"), "node")
    if light:
        small = sets.where(F.col("n").between(1, light)).select("doc_id", "n", "sig_a", "sig_b", "small")
        some = small.join(keys, (F.col("sig_a") == F.col("k_a")) & (F.col("sig_b") == F.col("k_b")) & (F.col("doc_id") == F.col("node")))
        links = links.unionByName(light_links(some.dropDuplicates(["node", "sig_a", "sig_b"]).select("node", "n", "small"), rule, light))
    # rows of one doc_id with several sets are one node of the graph
    found = components(links)
    labelled = named.join(found.withColumnRenamed("node", "f_node"), F.col("node") == F.col("f_node"), "left").select(
        F.col("sig_a").alias("k_a"), F.col("sig_b").alias("k_b"), F.coalesce("component", "node").alias("component"))
    told = sets.select("doc_id", "n", F.when((F.col("n") > 0) & F.col("doc_id").isNotNull(), F.col("sig_a")).alias("sig_a"), "sig_b")
    return told.join(labelled, (F.col("sig_a") == F.col("k_a")) & (F.col("sig_b") == F.col("k_b")), "left").select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component", "doc_id").alias("component_id"))


def op1_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents, 3-word n-grams, a Jaccard similarity of 0.9."""
    return link_components(common.table(spark, sf_dir, "documents").select("doc_id", "text"), Rule(3, 90, 100))


OP1_SQL = r"""
with recursive w as materialized (
    select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as w from documents
), g as materialized (
    select doc_id, case when len(w) = 0 then [] when len(w) < 3 then [array_to_string(w, ' ')] else list_distinct(list_transform(range(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2])) end as s from w
), e as materialized (
    select doc_id, len(s) as n, hash(gram) as h, gram from g, unnest(s) as u(gram)
), links as materialized (
    select a.doc_id as a, b.doc_id as b from e a join e b on a.h = b.h and a.gram = b.gram and a.doc_id <> b.doc_id and 10 * least(a.n, b.n) >= 9 * greatest(a.n, b.n)
    group by a.doc_id, b.doc_id, a.n, b.n having 100 * count(*) >= 90 * (a.n + b.n - count(*))
), reach(a, b) as (
    select doc_id, doc_id from g union select r.a, l.b from reach r join links l on l.a = r.b
)
select doc_id, cast(len(s) as bigint) as n_shingles, (select min(b) from reach where a = doc_id) as component_id from g
"""
