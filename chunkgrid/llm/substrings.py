"""Exact removal of repeated windows of words, by super-k-mers.

The minimiser of a window is the least hash of its m-word pieces. Consecutive windows with the minimiser
at one place travel as one packed string to the bucket of its hash; equal windows have equal minimisers,
so each bucket counts its windows exactly by sorting them. Buckets that hold too many different strings
are split by a second, third ... minimiser. A bitmap of fixed size tells which minimisers occur twice, so
that text without repeats stays where it is; where the bitmap is full more travels, with the same result.
"""

from __future__ import annotations

import hashlib
import struct
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StringType, StructField, StructType

from . import common

WINDOW = 35
PIECE = 8
#: The bitmap of minimisers that occur twice has 2**BITS bits, whatever the data.
BITS = 24
#: Different packed strings that a bucket may hold before it is split.
BUCKET = 2000
LEVELS = 4

_ODD = np.uint64(0x9E3779B97F4A7C15)
_MIX = np.uint64(0xBF58476D1CE4E5B9)


class _Hashes(dict):
    """64-bit hashes of words, remembered up to a fixed number."""

    def __missing__(self, word: str) -> int:
        if len(self) > 100_000:
            self.clear()
        h = self[word] = xxhash.xxh3_64_intdigest(word)
        return h


_hashes = _Hashes()


def piece_hashes(words: list[str], piece: int, level: int = 0) -> np.ndarray:
    """A hash of each run of piece words; levels give unrelated hashes."""
    h = np.fromiter(map(_hashes.__getitem__, words), dtype=np.uint64, count=len(words))
    n = len(words) - piece + 1
    with np.errstate(over="ignore"):
        out = np.full(n, np.uint64(level + 1) * _MIX)
        for k in range(piece):
            out = (out ^ h[k : k + n]) * _ODD
            out ^= out >> np.uint64(29)
        out *= _MIX
        out ^= out >> np.uint64(32)
    return out


def super_kmers(words: list[str], window: int, piece: int, level: int = 0, avoid: set[int] | frozenset[int] = frozenset()) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """first window, number of windows and minimiser of each run of windows with one minimiser place."""
    hashes = piece_hashes(words, piece, level)
    if avoid:  # minimisers of earlier levels are taken only where there is no other
        earlier = np.isin(piece_hashes(words, piece, level - 1), np.fromiter(avoid, np.uint64, len(avoid)))
        hashes = np.where(earlier, hashes | np.uint64(1 << 63), hashes & np.uint64((1 << 63) - 1))
    span = window - piece + 1
    places = np.lib.stride_tricks.sliding_window_view(hashes, span).argmin(axis=1) + np.arange(len(hashes) - span + 1)
    starts = np.flatnonzero(np.r_[True, places[1:] != places[:-1]])
    return starts, np.diff(np.r_[starts, len(places)]), hashes[places[starts]]


def _keyed(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", F.xxhash64("text").alias("text_key"), "text").where("text is not null")


def _repeated_bitmap(keyed: DataFrame, window: int, piece: int) -> np.ndarray:
    """Bits of the minimisers that two runs of windows share."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in (batch.slice(k, 256) for batch in batches for k in range(0, batch.num_rows, 256)):
            found = []
            for text in part["text"].to_pylist():
                words = common.words_of(text)
                if len(words) >= window:
                    found.append(super_kmers(words, window, piece)[2])
            if found:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(found).view(np.int64), pa.int64())], ["v"])

    twice = keyed.select("text").mapInArrow(common.lean(run), "v long").groupBy("v").agg(F.count("*").alias("n")).where("n > 1")
    return common.bitmap_of(twice, "v", BITS)


STRINGS = "doc_id long, text_key long, start int, h1 long, h2 long, v long, packed string, copies long"


def _packed(keyed: DataFrame, bitmap: np.ndarray, window: int, piece: int, held: int = 50_000) -> DataFrame:
    """Two kinds of rows: each run's place with its string's hashes, and each different string of a task with
    its copies there. A task forgets its strings when it has sent so many; a string may then come again.
    """
    sent = keyed.sparkSession.sparkContext.broadcast(bitmap)
    kinds = [pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64()]
    names = [x.split()[0] for x in STRINGS.split(", ")]

    def rows_of(columns: list[list]) -> pa.RecordBatch:
        n = len(columns[3])
        return pa.RecordBatch.from_arrays([pa.array(c, t) if c else pa.nulls(n, t) for c, t in zip(columns, kinds, strict=True)], names)

    def known(strings: dict) -> Iterator[pa.RecordBatch]:
        items = list(strings.items())
        for k in range(0, len(items), 5000):
            some = items[k : k + 5000]
            yield rows_of([[], [], [], [h[0] for h, _ in some], [h[1] for h, _ in some], [x[0] for _, x in some], [x[1] for _, x in some], [x[2] for _, x in some]])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits, strings = sent.value, {}
        for batch in batches:
            for k in range(0, batch.num_rows, 64):
                part = batch.slice(k, 64)
                out: list[list] = [[] for _ in names]
                for doc, key, text in zip(part["doc_id"].to_pylist(), part["text_key"].to_pylist(), part["text"].to_pylist(), strict=True):
                    words = common.words_of(text)
                    if len(words) < window:
                        continue
                    starts, counts, values = super_kmers(words, window, piece)
                    keep = common.in_bitmap(bits, values)
                    for a, n, v in zip(starts[keep].tolist(), counts[keep].tolist(), values[keep].view(np.int64).tolist(), strict=True):
                        packed = " ".join(words[a : a + n + window - 1])
                        h = struct.unpack("<qq", xxhash.xxh3_128_digest(packed))
                        for c, x in zip(out, (doc, key, a, *h), strict=False):
                            c.append(x)
                        if h in strings:
                            strings[h][2] += 1
                        else:
                            strings[h] = [v, packed, 1]
                if out[0]:
                    yield rows_of(out)
                if len(strings) > held:
                    yield from known(strings)
                    strings = {}
        yield from known(strings)

    return keyed.mapInArrow(common.lean(run), STRINGS)


BUCKETS = "bucket array<long>, h1 long, h2 long, packed string, copies long, shift int"


def _count_buckets(window: int):  # noqa: ANN202
    """For rows in the order of their buckets: sorts windows, and marks those whose copies add up to more than one.

    Equal windows are always in one bucket, so several buckets are sorted together. Rows of full buckets
    come back as they are.
    """

    def marked(rows: pa.Table) -> pa.RecordBatch:
        windows: list[tuple[str, int, int]] = []
        copies = rows["copies"].to_pylist()
        for r, packed in enumerate(rows["packed"].to_pylist()):
            words = packed.split(" ")
            windows.extend((" ".join(words[k : k + window]), r, k) for k in range(len(words) - window + 1))
        windows.sort()
        masks = [0] * rows.num_rows
        at = 0
        while at < len(windows):
            end, total, text = at, 0, windows[at][0]
            while end < len(windows) and windows[end][0] == text:
                total += copies[windows[end][1]]
                end += 1
            if total > 1:
                for _, r, k in windows[at:end]:
                    masks[r] |= 1 << k
            at = end
        found = [k for k, m in enumerate(masks) if m]
        shifts, n = rows["shift"].to_pylist(), len(found)
        told = rows.select(["h1", "h2"]).take(pa.array(found, pa.int64())).combine_chunks()
        return pa.RecordBatch.from_arrays(
            [pa.nulls(n, pa.list_(pa.int64())), _flat(told["h1"]), _flat(told["h2"]), pa.nulls(n, pa.string()), pa.nulls(n, pa.int64()), pa.nulls(n, pa.int32()), pa.array([masks[k] << shifts[k] for k in found], pa.int64())],
            ["bucket", "h1", "h2", "packed", "copies", "shift", "mask"],
        )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        count = 0
        for batch in batches:
            full = batch["full"].to_numpy(zero_copy_only=False)
            if full.any():
                back = batch.filter(pa.array(full)).select(["bucket", "h1", "h2", "packed", "copies", "shift"])
                yield pa.RecordBatch.from_arrays([*back.columns, pa.nulls(back.num_rows, pa.int64())], [*back.schema.names, "mask"])
                batch = batch.filter(pa.array(~full))
            held.append(batch)
            count += batch.num_rows
            if count < BUCKET:
                continue
            table = pa.Table.from_batches(held)
            deals = table["deal"].to_numpy()
            edges = np.flatnonzero(np.diff(deals)) + 1
            done = 0
            for cut in edges[np.r_[np.diff(edges // BUCKET) > 0, True]] if len(edges) else ():
                yield marked(table.slice(done, cut - done))
                done = int(cut)
            rest = table.slice(done).combine_chunks()
            held, count = rest.to_batches(), rest.num_rows
        if count:
            yield marked(pa.Table.from_batches(held))

    return run


def _flat(column: pa.ChunkedArray) -> pa.Array:
    return pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], column.type)


def _split(rows: DataFrame, window: int, piece: int, level: int) -> DataFrame:
    """The strings of full buckets cut again, by another minimiser, into the buckets of both."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[tuple] = []
            for bucket, h1, h2, packed, copies, shift in zip(*(batch[c].to_pylist() for c in ("bucket", "h1", "h2", "packed", "copies", "shift")), strict=True):
                words = packed.split(" ")
                starts, counts, values = super_kmers(words, window, piece, level, {bucket[-1] & (1 << 64) - 1})
                for a, n, v in zip(starts.tolist(), counts.tolist(), values.view(np.int64).tolist(), strict=True):
                    out.append(([*bucket, v], h1, h2, " ".join(words[a : a + n + window - 1]), copies, shift + a))
            if out:
                kinds = [pa.list_(pa.int64()), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int32()]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), kinds, strict=True)], batch.schema.names)

    return rows.mapInArrow(common.lean(run), BUCKETS)


def repeated_spans(docs: DataFrame, window: int = WINDOW, piece: int = PIECE) -> DataFrame:
    """doc_id, text_key, spans: (start, mask) of runs of windows; bit k of mask: the window at start + k is repeated."""
    keyed = _keyed(docs)
    rows = common.materialise(_packed(keyed, _repeated_bitmap(keyed, window, piece), window, piece), "super-k-mers")
    # dealt by minimiser once: the sums of a string's copies and the buckets' sizes need no other exchange
    level_rows = (
        rows.where("packed is not null").select("v", "h1", "h2", "packed", "copies").repartition("v").groupBy("v", "h1", "h2").agg(F.first("packed").alias("packed"), F.sum("copies").alias("copies"))
        .select(F.array("v").alias("bucket"), "h1", "h2", "packed", "copies", F.lit(0).alias("shift"), F.col("v").alias("deal"))
    )
    masks = []
    for level in range(1, LEVELS + 1):
        sized = level_rows.withColumn("held", F.count("*").over(Window.partitionBy("deal")))
        full = F.col("held") > (BUCKET if level < LEVELS else (1 << 62))  # always of held: else its window is pruned, and the order with it
        # the window leaves each partition in the order of its buckets
        counted = sized.withColumn("full", full).drop("held").mapInArrow(common.lean(_count_buckets(window)), BUCKETS + ", mask long")
        counted = common.materialise(counted, f"buckets-{level}")
        masks.append(counted.where("mask is not null").select("h1", "h2", "mask"))
        left = counted.where("mask is null").drop("mask")
        if left.isEmpty():
            break
        level_rows = _split(left, window, piece, level).withColumn("deal", F.xxhash64("bucket"))
    marked = masks[0]
    for m in masks[1:]:
        marked = marked.unionByName(m)
    marked = marked.groupBy("h1", "h2").agg(F.bit_or("mask").alias("mask"))
    places = rows.where("packed is null").select("doc_id", "text_key", "start", "h1", "h2")
    return places.join(marked, ["h1", "h2"]).groupBy("doc_id", "text_key").agg(F.collect_set(F.struct("start", "mask")).alias("spans"))


def _covered(n: int, spans: list[dict], window: int) -> np.ndarray:
    edges = np.zeros(n + 1, dtype=np.int64)
    for s in spans:
        k, mask = s["start"], s["mask"]
        while mask:
            low = (mask & -mask).bit_length() - 1
            mask >>= low
            run = (~mask & mask + 1).bit_length() - 1  # ones in a row
            edges[k + low] += 1
            edges[k + low + run + window - 1] -= 1
            k += low + run
            mask >>= run
    return np.cumsum(edges[:n]) > 0


def removed(docs: DataFrame, window: int = WINDOW, piece: int = PIECE, digest: bool = False, keep: list[str] | None = None) -> DataFrame:
    """Without the words that repeated windows cover: doc_id, n_words, n_removed and kept (or kept_sha256).

    kept is the remaining words joined by one space. Windows are judged on the input, all documents and
    all places together, so every copy loses its words. Null and short texts lose none; repeated rows
    are copies of each other; keep names columns of docs to return in place of doc_id.
    """
    spans = repeated_spans(docs, window, piece)
    last = "kept_sha256" if digest else "kept"
    told = ["n_words", "n_removed", last]
    kept = [c for c in (keep or ["doc_id"]) if c not in told]
    rows = docs.select(*dict.fromkeys([*kept, "doc_id", "text"])).withColumn("_text_key", F.xxhash64("text"))
    joined = rows.join(
        spans.select(F.col("doc_id").alias("_s_doc"), F.col("text_key").alias("_s_key"), F.col("spans").alias("_spans")), F.col("doc_id").eqNullSafe(F.col("_s_doc")) & (F.col("_text_key") == F.col("_s_key")), "left")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(0, batch.num_rows, 256):
                part = batch.slice(k, 256)
                n_words, n_removed, rests = [], [], []
                for text, where in zip(part["text"].to_pylist(), part["_spans"].to_pylist(), strict=True):
                    words = common.words_of(text)
                    n_words.append(len(words))
                    if where:
                        gone = _covered(len(words), where, window)
                        words = [w for w, g in zip(words, gone.tolist(), strict=True) if not g]
                    n_removed.append(n_words[-1] - len(words))
                    rest = " ".join(words)
                    rests.append(hashlib.sha256(rest.encode("utf-8")).hexdigest() if digest else rest)
                yield pa.RecordBatch.from_arrays([*[part[c] for c in kept], pa.array(n_words, pa.int64()), pa.array(n_removed, pa.int64()), pa.array(rests, pa.string())], [*kept, *told])

    schema = StructType([*docs.select(*kept).schema.fields, StructField("n_words", LongType()), StructField("n_removed", LongType()), StructField(last, StringType())])
    return joined.select(*dict.fromkeys([*kept, "text", "_spans"])).mapInArrow(common.lean(run), schema)


def op7_super_kmers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every whole text of documents, windows of 35 words."""
    return removed(common.table(spark, sf_dir, "documents"), digest=True)


OP7_SQL = r"""
with w as materialized (
    select row_number() over () as rid, doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') as w from documents
), p as materialized (
    select rid, i, array_to_string(w[i : i + 34], ' ') as win from w, unnest(range(1, len(w) - 33)) as u(i)
), again as materialized (
    select win from p group by win having count(*) > 1
), gone as materialized (
    select distinct rid, i + j as k from (select rid, i from p semi join again using (win)), range(35) as r(j)
), kept as materialized (
    select rid, count(*) as n, string_agg(word, ' ' order by k) as rest from (select rid, k, w[k] as word from w, unnest(range(1, len(w) + 1)) as u(k)) anti join gone using (rid, k) group by rid
)
select doc_id, cast(len(w) as bigint) as n_words, cast(len(w) - coalesce(n, 0) as bigint) as n_removed, sha256(coalesce(rest, '')) as kept_sha256 from w left join kept using (rid)
"""
