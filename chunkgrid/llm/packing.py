"""Mixture-controlled packing: deficit round-robin over source queues fills fixed windows.

Texts are tokenised once and written as a table. Rows are dealt at random into lanes of bounded size,
so each lane holds every source in about the corpus's proportions. Prefix sums over the lanes' token
counts by source say where each lane begins in the global run of tokens, and how much each source is
ahead of or behind its target there: so windows run on from one lane to the next without padding, and
each lane starts with the deficits that the lanes before it leave.
"""

from __future__ import annotations

import json
import os
import re
import zlib
from collections import deque
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import SparkFiles, TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common
from .bpe import ship
from .wordhash import PIECE, cased_words, mixed, pieces, text_runs

WINDOW = 2048
#: Tokens that one turn of a source gives at most: shorter turns hold a window closer to the targets.
TURN = 512
#: Tokens of one lane, about; a lane is what one task holds in memory.
LANE = 1 << 21

PIECES = "doc_id long, source string, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


#: White space but for the space and the line end.
_OTHER_SPACE = re.compile("[\t\x0b\x0c\r\x1c-\x1f\x85\xa0\u1680\u180e\u2000-\u200b\u2028\u2029\u202f\u205f\u3000\ufeff]")
_CONTROL_SPACE = np.zeros(256, dtype=bool)
_CONTROL_SPACE[[0x09, 0x0B, 0x0C, 0x0D, *range(0x1C, 0x20)]] = True
_FIRST = np.uint64(0x9E3779B97F4A7C15)


def _byte_letters() -> dict[str, int]:
    """The letter that byte-level vocabularies write for each byte: itself where it prints, else one from U+0100 on."""
    prints = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in set(prints)]
    return {chr(b): b for b in prints} | {chr(0x100 + k): b for k, b in enumerate(rest)}


def ranks_of(path: str) -> dict[bytes, int] | None:
    """The merges of a tokenizer file as ranks, where they say all that it does: byte-level BPE, merges in the order of their ids."""
    with open(path, encoding="utf-8") as f:
        told = json.load(f)
    model, before = told["model"], told.get("pre_tokenizer") or {}
    plain = (
        model.get("type") == "BPE" and before.get("type") == "ByteLevel" and not before.get("add_prefix_space") and before.get("use_regex", True) and not told.get("normalizer")
        and not model.get("dropout") and not model.get("ignore_merges") and not model.get("continuing_subword_prefix") and not model.get("end_of_word_suffix")
        and all(t.get("special") for t in told.get("added_tokens") or ())
    )
    if not plain:
        return None
    vocab, letters = model["vocab"], _byte_letters()
    specials = {t["content"] for t in told.get("added_tokens") or ()}
    ranks = {bytes(letters[c] for c in word): k for word, k in vocab.items() if word not in specials}
    made = [vocab["".join(m if isinstance(m, list) else m.split(" "))] for m in model["merges"]]
    single = [ranks.get(bytes([b]), -1) for b in range(256)]
    return ranks if made == sorted(made) and min(single) >= 0 and max(single) < made[0] and len(ranks) == 256 + len(made) else None


class Tokens:
    """Text to id bytes (unsigned 16-bit where the vocabulary allows, else 32-bit).

    Where white space is only single spaces and line ends between words, the pattern of byte-level BPE
    cuts before each space and around each line end. So words are found in the texts' bytes, what each
    distinct word gives is remembered, up to a fixed number of words, and a text's ids are gathered from that.
    Words not met before go through the file's merges as ranks. Other texts, and other kinds of
    tokenizer, go to the tokenizer whole.
    """

    def __init__(self, path: str, end_id: int, remember: int = 1_500_000) -> None:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = True
        self.code = "H" if self.tokenizer.get_vocab_size() <= 1 << 16 else "I"
        self.kind = np.dtype(np.uint16 if self.code == "H" else np.uint32)
        self.end = np.array([end_id], dtype=self.kind)
        line_end = self.tokenizer.encode("\n", add_special_tokens=False).ids
        ranks = ranks_of(path) if len(line_end) == 1 else None
        self.by_rank = None
        if ranks:
            from chunkgrid import _tokenizer_assets
            import tiktoken

            self.by_rank = tiktoken.Encoding("words", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
        self.line_end = line_end[0]
        self.remember = remember
        self._forget()

    def _forget(self) -> None:
        """The store begins with the line end and the end id."""
        self.keys, self.at, self.size = np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64)
        self.store = np.array([self.line_end, self.end[0]], dtype=self.kind)

    def _whole(self, text: str) -> np.ndarray:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, dtype=self.kind)

    def _odd(self, buf: np.ndarray, begins: np.ndarray) -> np.ndarray:
        """Texts whose white space is not single spaces and line ends between words."""
        space = (buf == 0x20) | (buf == 0x0A)
        bad = space & np.r_[space[1:], False] | _CONTROL_SPACE[buf]
        sizes = np.diff(begins)
        held = np.flatnonzero(sizes)
        odd = np.zeros(len(sizes), dtype=bool)
        last = begins[held + 1] - 1
        bad[last] |= space[last]
        bad[begins[held]] |= space[begins[held]]
        odd[held] = np.logical_or.reduceat(bad, begins[held]) if len(held) else False
        high = np.zeros(len(sizes), dtype=bool)
        high[held] = np.logical_or.reduceat(buf >= 0x80, begins[held]) if len(held) else False
        for k in np.flatnonzero(high & ~odd).tolist():
            odd[k] = _OTHER_SPACE.search(buf[begins[k] : begins[k + 1]].tobytes().decode("utf-8")) is not None
        return odd

    def _learn(self, keys: np.ndarray, words: list[str]) -> None:
        """Remembers what words give; keys are theirs, in order."""
        ids = np.array(self.by_rank.encode_ordinary("\n".join(words)) + [self.line_end])
        ends = np.flatnonzero(ids == self.line_end)
        begins = np.r_[0, ends[:-1] + 1]
        where = np.searchsorted(self.keys, keys)
        self.keys = np.insert(self.keys, where, keys)
        self.at = np.insert(self.at, where, begins + len(self.store))
        self.size = np.insert(self.size, where, ends - begins)
        self.store = np.concatenate([self.store, ids.astype(self.kind)])

    def _gathered(self, buf: np.ndarray, begins: np.ndarray, odd: np.ndarray, ends: bool) -> tuple[np.ndarray, np.ndarray]:
        """The ids of texts one after the other, odd ones as empty, and where each text's begin; ends: with the end id."""
        sizes = np.diff(begins)
        inside = (buf != 0x20) & (buf != 0x0A)
        lines = buf == 0x0A
        if odd.any():
            plain = np.repeat(~odd, sizes)
            inside &= plain
            lines &= plain
        starts, stops, keys = cased_words(buf, inside, begins)
        before = np.where(starts > 0, buf[starts - 1], 0) if len(starts) else np.zeros(0, np.uint8)
        first_byte = np.zeros(len(buf) + 1, dtype=bool)
        first_byte[begins] = True
        spaced = (before == 0x20) & ~first_byte[starts]
        keys = np.where(spaced, keys, mixed(keys ^ _FIRST, _FIRST))
        distinct, sample, which = np.unique(keys, return_index=True, return_inverse=True)
        if len(self.keys) > self.remember:
            self._forget()
        where = np.minimum(np.searchsorted(self.keys, distinct), max(len(self.keys) - 1, 0))
        new = np.flatnonzero(self.keys[where] != distinct) if len(self.keys) else np.arange(len(distinct))
        if len(new):
            picked = sample[new]
            data = buf.tobytes()
            self._learn(distinct[new], [(" " if s else "") + data[a:b].decode("utf-8") for s, a, b in zip(spaced[picked].tolist(), starts[picked].tolist(), stops[picked].tolist(), strict=True)])
            where = np.searchsorted(self.keys, distinct)
        line_at = np.flatnonzero(lines)
        # by place: a word or line end at its byte, a text's end before whatever begins there
        place = [2 * starts, 2 * line_at]
        at = [self.at[where][which], np.zeros(len(line_at), np.int64)] if len(starts) else [np.zeros(0, np.int64), np.zeros(len(line_at), np.int64)]
        size = [self.size[where][which] if len(starts) else np.zeros(0, np.int64), np.ones(len(line_at), np.int64)]
        text = [np.searchsorted(begins, starts, side="right") - 1, np.searchsorted(begins, line_at, side="right") - 1]
        if ends:
            place.append(2 * begins[1:] - 1)
            at.append(np.ones(len(sizes), np.int64))
            size.append(np.ones(len(sizes), np.int64))
            text.append(np.arange(len(sizes)))
        place, at, size, text = (np.concatenate(x) for x in (place, at, size, text))
        order = np.lexsort((place, text))
        at, size, text = at[order], size[order], text[order]
        run = np.cumsum(size)
        total = int(run[-1]) if len(run) else 0
        ids = self.store[np.repeat(at - (run - size), size) + np.arange(total)]
        out = np.zeros(len(sizes) + 1, np.int64)
        np.cumsum(np.bincount(text, weights=size, minlength=len(sizes)).astype(np.int64), out=out[1:])
        return ids, out

    def encode(self, texts: pa.Array) -> list[bytes]:
        """The id bytes of each text and the end id; null is empty."""
        out: list[bytes] = []
        for buf, begins in text_runs(texts):
            odd = self._odd(buf, begins) if self.by_rank else np.ones(len(begins) - 1, dtype=bool)
            if len(begins) == 2 and not odd[0] and len(buf) > 2 * PIECE:
                parts = [self._gathered(x, np.array([0, len(x)]), odd, False)[0] for x in pieces(buf)]
                out.append(np.concatenate([*parts, self.end]).tobytes())
                continue
            if odd.all():
                ids, at = np.zeros(0, self.kind), np.zeros(len(begins), np.int64)
            else:
                ids, at = self._gathered(buf, begins, odd, True)
            for k, (a, b) in enumerate(zip(at[:-1].tolist(), at[1:].tolist(), strict=True)):
                if odd[k]:
                    text = buf[begins[k] : begins[k + 1]].tobytes().decode("utf-8")
                    out.append(np.concatenate([self._whole(text), self.end]).tobytes())
                else:
                    out.append(ids[a:b].tobytes())
        return out


_tokens: dict[tuple[str, int], Tokens] = {}


def tokenise(docs: DataFrame, tokenizer_path: str, end_id: int = 1) -> DataFrame:
    """doc_id, source, row (one number a row), n, ids: each whole text's ids, then end_id; null is empty."""
    name = ship(docs.sparkSession, tokenizer_path)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key = (SparkFiles.get(name), end_id)
        if key not in _tokens:
            _tokens[key] = Tokens(*key)
            common.give_back()  # the tokenizer's file, as it was read
        tokens, row = _tokens[key], TaskContext.get().partitionId() << 36
        size = tokens.kind.itemsize
        for batch in batches:
            for k in range(0, batch.num_rows, 512):
                part = batch.slice(k, 512)
                ids = tokens.encode(part["text"])
                yield pa.RecordBatch.from_arrays(
                    [part["doc_id"].cast(pa.int64()), part["source"].cast(pa.string()), pa.array(range(row, row + len(ids)), pa.int64()),
                     pa.array([len(x) // size for x in ids], pa.int64()), pa.array(ids, pa.binary())],
                    ["doc_id", "source", "row", "n", "ids"],
                )
                row += len(ids)

    source = F.col("source") if "source" in docs.columns else F.lit(None).cast("string")
    return docs.select("doc_id", "text", source.alias("source")).mapInArrow(common.lean(run), "doc_id long, source string, row long, n long, ids binary")


class RoundRobin:
    """Deficit round-robin: each window credits every source with its share; a turn spends what it takes."""

    def __init__(self, queues: dict[str | None, deque], shares: dict[str | None, float], deficits: dict[str | None, float], begin: int, window: int, turn: int) -> None:
        self.names = sorted(queues, key=lambda s: (s is not None, s))
        self.queues = [queues[s] for s in self.names]
        self.share = np.array([shares[s] for s in self.names])
        self.deficit = np.array([deficits[s] for s in self.names], dtype=float)
        self.at, self.window, self.turn = begin, window, turn

    def pieces(self) -> Iterator[tuple[int, int, int, int]]:
        """(document's number, start in it, length, global position), gapless from begin."""
        pointer, open_queues = 0, sum(1 for q in self.queues if q)
        left_of = {}  # tokens of a queue's first document that have been dealt
        space = self.window - self.at % self.window
        self.deficit += self.share * space
        count = len(self.queues)
        while open_queues:
            pick = -1
            for step in range(count):
                k = (pointer + step) % count
                if self.queues[k]:
                    head = self.queues[k][0]
                    if self.deficit[k] >= min(head[1] - left_of.get(k, 0), self.turn, space):
                        pick = k
                        break
            if pick < 0:  # none has saved enough: the one furthest behind goes on credit
                pick = max((k for k in range(count) if self.queues[k]), key=lambda k: (self.deficit[k], -k))
            pointer = pick
            number, size = self.queues[pick][0]
            done = left_of.get(pick, 0)
            take = min(size - done, self.turn, space)
            yield number, done, take, self.at
            self.at += take
            space -= take
            self.deficit[pick] -= take
            if done + take == size:
                self.queues[pick].popleft()
                left_of[pick] = 0
                open_queues -= not self.queues[pick]
                pointer = (pick + 1) % count
            else:
                left_of[pick] = done + take
                if self.deficit[pick] < min(size - done - take, self.turn):
                    pointer = (pick + 1) % count
            if not space:
                space = self.window
                self.deficit += self.share * space


def _joined(pieces: Iterable[tuple[int, int, int, int]], window: int) -> Iterator[tuple[int, int, int, int]]:
    """Neighbouring pieces of one document in one window become one."""
    last = None
    for p in pieces:
        if last and p[0] == last[0] and p[1] == last[1] + last[2] and p[3] // window == last[3] // window:
            last = (last[0], last[1], last[2] + p[2], last[3])
        else:
            if last:
                yield last
            last = p
    if last:
        yield last


def pack(docs: DataFrame, tokenizer_path: str, end_id: int = 1, weights: dict[str, float] | None = None, window: int = WINDOW, turn: int = TURN, lane_tokens: int = LANE, with_ids: bool = False) -> DataFrame:
    """One row for each piece: where it is in its document and in which sequence it lies.

    weights: target share of each source (others get none until these run out); by default each source's
    share of all tokens. Every id of every row lies in exactly one piece; null and empty texts are their
    end id alone; a null source is a queue of its own; repeated rows are packed as often as they occur.
    Only the very last sequence can be short. with_ids adds the piece's ids as unsigned 32-bit numbers.
    """
    spark = docs.sparkSession
    tokens = common.materialise(tokenise(docs, tokenizer_path, end_id), "tokens")
    by_source = tokens.groupBy(F.col("source").alias("of")).agg(F.sum("n").alias("n"))
    total = tokens.agg(F.sum("n")).first()[0] or 0
    lanes = max(1, -(-total // lane_tokens))
    lane = F.pmod(F.xxhash64("row"), F.lit(lanes))
    counts = tokens.groupBy(lane.alias("in_lane"), F.col("source").alias("of_source")).agg(F.sum("n").alias("n"))
    begins = _running(counts.groupBy(F.col("in_lane").alias("lane")).agg(F.sum("n").alias("n")))
    if weights:
        whole = sum(weights.values())
        share = F.coalesce(*[F.when(F.col("of_source") == s, F.lit(w / whole)) for s, w in weights.items()], F.lit(0.0))
    else:
        share = F.col("share")
        counts = counts.join(by_source.select("of", (F.col("n") / F.lit(max(total, 1))).alias("share")), F.col("of_source").eqNullSafe(F.col("of"))).drop("of")
    before = F.sum("n").over(Window.partitionBy("of_source").orderBy("in_lane").rowsBetween(Window.unboundedPreceding, -1))
    carry = (
        counts.withColumn("share", share).withColumn("before", F.coalesce(before, F.lit(0))).join(begins, F.col("in_lane") == F.col("lane"))
        .select("in_lane", "of_source", "begin", "share", (F.col("share") * F.col("begin") - F.col("before")).alias("deficit"))
    )
    schema = PIECES + (", ids binary" if with_ids else "")

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        rows = left.sort_by("row")
        ids, sizes, sources, names = rows["ids"], rows["n"].to_pylist(), rows["source"].to_pylist(), rows["doc_id"].to_pylist()
        plan = {s: (b, w, d) for s, b, w, d in zip(*(right[c].to_pylist() for c in ("of_source", "begin", "share", "deficit")), strict=True)}
        queues: dict[str | None, deque] = {}
        for k, s in enumerate(sources):
            queues.setdefault(s, deque()).append((k, sizes[k]))
        begin = next(iter(plan.values()))[0]
        robin = RoundRobin(queues, {s: plan[s][1] for s in queues}, {s: plan[s][2] for s in queues}, begin, window, turn)
        out: list[tuple] = []
        data: list[bytes] = []
        for k, start, length, at in _joined(robin.pieces(), window):
            held = np.frombuffer(ids[k].as_buffer(), dtype="<u2" if len(ids[k].as_buffer()) == 2 * sizes[k] else "<u4")
            piece = held[start : start + length].astype("<u4").tobytes()
            out.append((names[k], sources[k], start, length, zlib.crc32(piece), sizes[k], at // window, at % window))
            if with_ids:
                data.append(piece)
        kinds = [pa.int64(), pa.string(), *[pa.int64()] * 6]
        columns = [pa.array(c, t) for c, t in zip(zip(*out, strict=True), kinds, strict=True)] + ([pa.array(data, pa.binary())] if with_ids else [])
        return pa.table(columns, names=[x.split()[0] for x in schema.split(", ")])

    dealt = tokens.withColumn("lane", lane)
    return dealt.groupBy("lane").cogroup(carry.groupBy("in_lane")).applyInArrow(run, schema)


def _running(counts: DataFrame, block: int = 1024) -> DataFrame:
    """lane, begin: the sum of n over all earlier lanes, by blocks, so that no task sees all lanes' rows."""
    blocked = counts.withColumn("block", F.floor(F.col("lane") / block))
    inside = Window.partitionBy("block").orderBy("lane").rowsBetween(Window.unboundedPreceding, -1)
    blocks = blocked.groupBy("block").agg(F.sum("n").alias("n"))
    ahead = blocks.select("block", F.coalesce(F.sum("n").over(Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("ahead"))
    return blocked.join(ahead, "block").select("lane", (F.coalesce(F.sum("n").over(inside), F.lit(0)) + F.col("ahead")).alias("begin"))


def op2_mixture_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents, packed into windows of 2048 tokens at the corpus's own mixture of sources."""
    from chunkgrid import _tokenizer_assets

    return pack(common.table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))
