"""Byte-level BPE as a lazily determinised finite-state transducer, and a streaming decoder.

A token sequence is the BPE encoding of its bytes exactly when each adjacent pair is: merging the two
tokens' bytes on their own gives the same two tokens back. So the last token of every prefix is known
from the last tokens of shorter prefixes, and a token may be emitted once every prefix that a longer
token could still start from agrees on it. A state is the last emitted token with the bytes that are
still open; states and transitions are built when first met, and all dropped at a fixed number of them.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Iterable, Iterator

import pyarrow as pa
import regex
from pyspark import SparkFiles
from pyspark.sql import DataFrame, SparkSession

from . import common


def read_ranks(lines: Iterable[bytes]) -> dict[bytes, int]:
    """Token bytes to rank, from lines of base64 and a number."""
    return {base64.b64decode(a): int(b) for a, b in (x.split() for x in lines if x.strip())}


_BYTES = [bytes((b,)) for b in range(256)]


class _State(dict):
    """The moves of one state by byte: (tokens emitted, the state reached), each made when first asked for."""

    __slots__ = ("machine", "state")

    def __init__(self, machine: Transducer, state: tuple) -> None:
        super().__init__()
        self.machine, self.state = machine, state

    def __missing__(self, byte: int) -> tuple:
        machine = self.machine
        tokens, reached = machine._advance(self.state, byte)
        to = machine.index.get(reached)
        if to is None:
            to = machine.index[reached] = _State(machine, reached)
        machine.moves += 1
        step = self[byte] = (tokens, to)
        return step


class Transducer:
    """Encodes one pre-token at a time; bounded memory whatever it reads."""

    START = (-1, b"", ())

    def __init__(self, ranks: dict[bytes, int], max_moves: int = 600_000) -> None:
        self.ranks, self.max_moves = ranks, max_moves
        self.longest = max(map(len, ranks))
        self.prefixes = {t[:k] for t in ranks for k in range(1, len(t))}
        self.bytes_of = {i: t for t, i in ranks.items()}
        self.size_of = {i: len(t) for t, i in ranks.items()}
        self.pairs: dict[int, bool] = {}
        self.index: dict[tuple, _State] = {}
        self._forget()

    def _forget(self) -> None:
        for state in self.index.values():  # states point at each other
            state.clear()
        self.start = _State(self, self.START)
        self.index = {self.START: self.start}
        self.moves = 0

    def merge(self, piece: bytes) -> list[int]:
        """The definition: join the adjacent pair of least rank, leftmost first, until none is left."""
        parts, ranks = [piece[k : k + 1] for k in range(len(piece))], self.ranks
        while len(parts) > 1:
            best, at = None, -1
            for k in range(len(parts) - 1):
                r = ranks.get(parts[k] + parts[k + 1])
                if r is not None and (best is None or r < best):
                    best, at = r, k
            if best is None:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return [ranks[p] for p in parts]

    def _adjacent(self, left: int, right: int) -> bool:
        """May right follow left in an encoding? left -1 is the start; then right must encode to itself."""
        key = (left + 1) << 20 | right
        known = self.pairs.get(key)
        if known is None:
            if left < 0:
                known = self.merge(self.bytes_of[right]) == [right]
            else:
                known = self.merge(self.bytes_of[left] + self.bytes_of[right]) == [left, right]
            if len(self.pairs) >= self.max_moves:
                self.pairs.clear()
            self.pairs[key] = known
        return known

    def _advance(self, state: tuple, byte: int) -> tuple[tuple[int, ...], tuple]:
        """One byte more, from (last emitted token, open bytes, last token of each open prefix or -2 for none).

        Prefixes that no longer token can start from and no open path crosses are forgotten (-2), and so is
        the last emitted token where nothing can follow it any more: states that act alike are one.
        """
        before, pending, lasts = state
        pending += _BYTES[byte]
        end, found, ranks = len(pending), -2, self.ranks
        for j in range(max(0, end - self.longest), end):
            left = lasts[j - 1] if j else before
            if left != -2:
                token = ranks.get(pending[j:])
                if token is not None and self._adjacent(left, token):
                    found = token
                    break
        lasts += (found,)
        # where a token that reaches past these bytes could start
        prefixes = self.prefixes
        live = [j for j in range(end) if (lasts[j - 1] if j else before) != -2 and pending[j:] in prefixes]
        if found != -2:
            live.append(end)
        sizes = self.size_of
        used, keep, shared = {0}, 0, None
        for j in live:
            path = [j]
            while j > 0:
                j -= sizes[lasts[j - 1]]
                path.append(j)
            used.update(path)
            shared = set(path) if shared is None else shared.intersection(path)
        if shared:
            keep = max(shared)
        out, j = [], keep
        while j > 0:
            out.append(lasts[j - 1])
            j -= sizes[lasts[j - 1]]
        follows = out[0] if keep else before
        if keep not in live:
            follows = -2
        return tuple(reversed(out)), (follows, pending[keep:], tuple([lasts[j - 1] if j in used else -2 for j in range(keep + 1, end + 1)]))

    def encode_piece(self, piece: bytes) -> list[int]:
        whole = self.ranks.get(piece)
        if whole is not None:
            return [whole]
        if self.moves > self.max_moves:
            self._forget()
        out: list[int] = []
        at = self.start
        for b in piece:
            tokens, at = at[b]
            if tokens:
                out += tokens
        _, pending, lasts = at.state
        tail, j = [], len(pending)
        while j > 0:
            if lasts[j - 1] < 0:  # a vocabulary with tokens that no merge reaches
                return self.merge(piece)
            tail.append(lasts[j - 1])
            j -= len(self.bytes_of[lasts[j - 1]])
        return out + tail[::-1]


class Utf8Machine:
    """Bytes in any cuts to text: complete characters come out at once, an open one is held back."""

    def __init__(self) -> None:
        self.held = b""

    @staticmethod
    def _open_bytes(data: bytes) -> int:
        """How many bytes at the end belong to a character that isn't complete yet."""
        for back in range(1, min(3, len(data)) + 1):
            b = data[-back]
            if b & 0xC0 == 0x80:
                continue
            need = 2 if b >> 5 == 0b110 else 3 if b >> 4 == 0b1110 else 4 if b >> 3 == 0b11110 else 1
            return back if need > back else 0
        return 0

    def feed(self, data: bytes) -> str:
        data = self.held + data
        cut = len(data) - self._open_bytes(data)
        self.held = data[cut:]
        return data[:cut].decode("utf-8", errors="replace")

    def finish(self) -> str:
        rest, self.held = self.held, b""
        return rest.decode("utf-8", errors="replace")


#: A space that no non-space follows.
_BLANK = re.compile(r" (?:\s|\Z)")


class Codec:
    """Whole texts to ids and back; what short segments encode to is remembered up to a fixed number."""

    def __init__(self, ranks: dict[bytes, int], pattern: str, remember: int = 500_000) -> None:
        self.machine = Transducer(ranks)
        self.cut = regex.compile(pattern).findall
        self.remember = remember
        self.pieces: dict[str, str] = {}
        self.first = _Memo(self, "")
        self.later = _Memo(self, " ")
        self.by_name = {str(i): t for t, i in ranks.items()}

    def _segment(self, text: str) -> str:
        out, pieces, cut = [], self.pieces, self.cut(text)
        if len(cut) == 1:  # the caller remembers it
            return " ".join(map(str, self.machine.encode_piece(text.encode("utf-8"))))
        for piece in cut:
            ids = pieces.get(piece)
            if ids is None:
                ids = " ".join(map(str, self.machine.encode_piece(piece.encode("utf-8"))))
                if len(piece) < 64:
                    if len(pieces) >= self.remember:
                        pieces.clear()
                    pieces[piece] = ids
            out.append(ids)
        return " ".join(out)

    def encode(self, text: str | None) -> str:
        """Decimal ids joined by one space.

        The pattern always cuts before a space that a non-space follows, so these segments are independent.
        """
        if not text:
            return ""
        parts = text.split(" ")
        if _BLANK.search(text):
            parts = _rejoined(parts)
        head = self.first[parts[0]] if parts[0] else ""
        rest = " ".join(map(self.later.__getitem__, parts[1:]))
        self.later.trim()
        self.first.trim()
        return f"{head} {rest}" if head and rest else head or rest

    def decode_stream(self, names: Iterable[str], chunk: int = 4096) -> Iterator[str]:
        """Text in pieces, whatever the ids' cuts do to characters."""
        machine, table = Utf8Machine(), self.by_name
        names = list(names)
        for k in range(0, len(names), chunk):
            yield machine.feed(b"".join(map(table.__getitem__, names[k : k + chunk])))
        yield machine.finish()


class _Memo(dict):
    def __init__(self, codec: Codec, before: str) -> None:
        super().__init__()
        self.codec, self.before = codec, before

    def __missing__(self, part: str) -> str:
        ids = self.codec._segment(self.before + part)
        if len(part) < 64:
            self[part] = ids
        return ids

    def trim(self) -> None:
        if len(self) > self.codec.remember:
            self.clear()


def _rejoined(parts: list[str]) -> list[str]:
    """Undo cuts at spaces that no non-space follows."""
    out = [[parts[0]]]
    for p in parts[1:]:
        if p and not p[0].isspace():
            out.append([p])
        else:
            out[-1].append(p)
    return [" ".join(x) for x in out]


_codecs: dict[tuple[str, str], Codec] = {}


def codec_for(path: str, pattern: str) -> Codec:
    """One codec a process, from a rank file that addFile() has sent or that lies at path."""
    if (path, pattern) not in _codecs:
        with open(path, "rb") as lines:
            _codecs[path, pattern] = Codec(read_ranks(lines), pattern)
    return _codecs[path, pattern]


def ship(spark: SparkSession, path: str) -> str:
    """Send a vocabulary file to all executors; its name there."""
    spark.sparkContext.addFile(path)
    return path.rsplit("/", 1)[-1]


def encode_documents(docs: DataFrame, ranks_path: str, pattern: str) -> DataFrame:
    """docs with text: doc_id, ids (decimal, joined by one space), n_tokens.

    Null and empty texts have no ids; repeated rows give repeated rows; other columns are ignored.
    """
    name = ship(docs.sparkSession, ranks_path)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = codec_for(SparkFiles.get(name), pattern)
        for batch in batches:
            for part in _slices(batch):
                ids = [codec.encode(t) for t in part["text"].to_pylist()]
                yield pa.RecordBatch.from_arrays(
                    [part["doc_id"].cast(pa.int64()), pa.array(ids, pa.large_string()).cast(pa.string()),
                     pa.array([x.count(" ") + 1 if x else 0 for x in ids], pa.int64())],
                    ["doc_id", "ids", "n_tokens"],
                )

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, ids string, n_tokens long")


def decode_documents(encoded: DataFrame, ranks_path: str, pattern: str) -> DataFrame:
    """doc_id and ids back to doc_id and text."""
    name = ship(encoded.sparkSession, ranks_path)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = codec_for(SparkFiles.get(name), pattern)
        for batch in batches:
            for part in _slices(batch):
                texts = ["".join(codec.decode_stream((x or "").split())) for x in part["ids"].to_pylist()]
                yield pa.RecordBatch.from_arrays([part["doc_id"].cast(pa.int64()), pa.array(texts, pa.string())], ["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, text string")


def round_trip_digest(docs: DataFrame, ranks_path: str, pattern: str) -> DataFrame:
    """encode, then decode the ids, in one pass: doc_id, n_tokens, ids_sha256, decoded_sha256.

    Null texts count as empty. The ids of a text never leave the task.
    """
    name = ship(docs.sparkSession, ranks_path)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = codec_for(SparkFiles.get(name), pattern)
        for batch in batches:
            for part in _slices(batch):
                counts, ids_hex, text_hex = [], [], []
                for text in part["text"].to_pylist():
                    ids = codec.encode(text)
                    names = ids.split()
                    digest = hashlib.sha256()
                    for piece in codec.decode_stream(names):
                        digest.update(piece.encode("utf-8"))
                    counts.append(len(names))
                    ids_hex.append(hashlib.sha256(ids.encode("ascii")).hexdigest())
                    text_hex.append(digest.hexdigest())
                yield pa.RecordBatch.from_arrays(
                    [part["doc_id"].cast(pa.int64()), pa.array(counts, pa.int64()), pa.array(ids_hex, pa.string()), pa.array(text_hex, pa.string())],
                    ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"],
                )

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def _slices(batch: pa.RecordBatch, rows: int = 256) -> Iterator[pa.RecordBatch]:
    for k in range(0, batch.num_rows, rows):
        yield batch.slice(k, rows)


def op6_bpe_transducer(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every whole text of documents, encoded and decoded with the public 50k ranks."""
    from chunkgrid import _tokenizer_assets

    return round_trip_digest(common.table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)
