"""Toxicity: a weighted lexicon matched by Aho-Corasick over folded text, normalised by length.

Folding maps homoglyphs and full-width letters to plain ones and, inside words that hold a letter,
digits and signs to the letters that they stand for. Terms match at word bounds; what an exception phrase
covers doesn't count. Terms of any language, whole words and beginnings of words, are learned from labelled
rows beside a fixed list; term weights and the two parameters of the score are fitted on the same rows.
"""

from __future__ import annotations

import math
import re
import unicodedata
from collections import Counter
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, LongType, StructField, StructType

from . import common

#: Terms known beforehand, with the weight they have where no label says more.
TERMS = {
    "idiot": 1.0, "idiots": 1.0, "idiotic": 1.0, "moron": 1.0, "morons": 1.0, "moronic": 1.0, "stupid": 0.8, "loser": 0.8, "losers": 0.8,
    "worthless": 0.8, "scum": 1.0, "trash": 0.6, "pathetic": 0.8, "disgusting": 0.8, "clown": 0.6, "clowns": 0.6, "dumb": 0.7, "dumbass": 1.2,
    "imbecile": 1.0, "cretin": 1.0, "jerk": 0.7, "bastard": 1.0, "asshole": 1.2, "bitch": 1.2, "shit": 1.0, "fuck": 1.2, "fucking": 1.2,
    "retard": 1.2, "vermin": 0.8, "filth": 0.7, "freak": 0.6, "pig": 0.4, "shut up": 0.6, "go to hell": 1.0, "drop dead": 1.0, "kill yourself": 1.5,
}
#: Phrases whose words are harmless together.
EXCEPTIONS = (
    "trash can", "trash bin", "trash bag", "trash collection", "class clown", "clown fish", "clown car", "circus clown", "pig iron", "guinea pig",
    "freak accident", "freak wave", "not stupid", "no idiot", "not an idiot", "sore loser", "dumb luck", "dumb terminal", "dumb waiter", "soda jerk", "knee jerk",
)
#: Letters of other scripts that look like Latin ones.
HOMOGLYPHS = {
    "а": "a", "е": "e", "о": "o", "р": "p", "с": "c", "у": "y", "х": "x", "і": "i", "ј": "j", "ѕ": "s", "һ": "h", "ԁ": "d", "ԛ": "q", "ԝ": "w", "к": "k", "м": "m", "т": "t", "в": "b", "н": "h",
    "α": "a", "ε": "e", "ι": "i", "ο": "o", "ρ": "p", "τ": "t", "υ": "u", "ν": "v", "κ": "k", "χ": "x", "ϲ": "c", "ı": "i", "ł": "l", "ø": "o", "ß": "ss", "ɡ": "g", "ɑ": "a", "ⅼ": "l", "ꜱ": "s", "ʀ": "r",
}
#: Digits and signs written for letters.
SUBSTITUTES = {"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "8": "b", "9": "g", "@": "a", "$": "s", "!": "i", "|": "l", "+": "t"}
ZERO_WIDTH = "​‌‍⁠﻿­"

#: A learned term is in this many labelled texts or more and has this smoothed log-odds or more; a beginning of
#: a word, written with a star, has this many letters or more.
SUPPORT, LEAST_ODDS, LEAST_PREFIX = 5, 2.5, 5
HELD_ENTRIES = 500_000  #: counts that a task holds before it hands them on
SLICE = 512  #: texts that a task takes up at once

_LEET = str.maketrans(SUBSTITUTES)
_LEET_L = str.maketrans(SUBSTITUTES | {"1": "l", "!": "l"})
_LEET_WORD = re.compile(r"(?=[^\s]*[a-z])(?=[^\s]*[0-9@$!|+])[a-z0-9@$!|+]+")
_GAP = re.compile(r"[^a-z0-9]+")


def _fold_table() -> dict[int, str]:
    table: dict[int, str] = {ord(c): "" for c in ZERO_WIDTH}
    for c in range(0x80, 0x250):  # accents off
        base = unicodedata.normalize("NFKD", chr(c)).lower()
        plain = "".join(x for x in base if not unicodedata.combining(x))
        if plain.isascii() and plain.isalpha():
            table[c] = plain
    for c in range(0xFF01, 0xFF5F):  # full-width forms
        table[c] = chr(c - 0xFEE0).lower()
    table |= {ord(c): x for c, x in HOMOGLYPHS.items()} | {ord(c.upper()): x for c, x in HOMOGLYPHS.items() if len(c.upper()) == 1 and c.upper() != c}
    table |= {ord(c): c.lower() for c in common.UPPER}
    return table


_FOLD = _fold_table()


def fold(text: str) -> str:
    """Lower case, homoglyphs and accents to plain letters, zero-width characters gone."""
    return text.lower() if text.isascii() else text.translate(_FOLD)


def _spell_out(found: re.Match) -> str:
    """A word with digits or signs in it, read as letters; what stands at its end is punctuation."""
    word = found[0]
    core = word.rstrip("!+|")
    if core.isalpha():
        return word
    return " " + core.translate(_LEET) + " " + (core.translate(_LEET_L) if "1" in core or "!" in core else "") + " "


@dataclass(frozen=True)
class Model:
    """terms: weights; the score is the logistic of bias + slope * log1p(scale * weighted hits / sqrt(words)).

    A term that ends in a star is the beginning of a word.
    """

    terms: tuple[tuple[str, float], ...]
    exceptions: tuple[str, ...] = EXCEPTIONS
    bias: float = -3.0
    slope: float = 4.0

    def automaton(self):  # noqa: ANN201
        import ahocorasick

        machine = ahocorasick.Automaton()
        for phrase in self.exceptions:
            machine.add_word(f" {phrase} ", (len(phrase), 0, None))
        for term, _ in self.terms:
            bare = term.removesuffix("*")
            machine.add_word(f" {bare} " if bare == term else f" {bare}", (len(bare), int(bare != term), term))
        machine.make_automaton()
        return machine


class Matcher:
    def __init__(self, model: Model) -> None:
        self.model, self.machine = model, model.automaton()

    def prepared(self, text: str) -> str:
        plain = fold(text)
        if _LEET_SIGNS.search(plain):
            plain = _LEET_WORD.sub(_spell_out, plain)
        return " " + _GAP.sub(" ", plain).strip() + " "

    def hits(self, text: str | None) -> tuple[list[str], int]:
        """The terms found, exceptions taken out, and the number of words; of terms that begin at one word the longest counts."""
        if not text:
            return [], 0
        plain = self.prepared(text)
        covered, best = [], {}
        for end, (size, more, term) in self.machine.iter(plain):
            a, b = end - size + more, end + more
            if term is None:
                covered.append((a, b))
            elif a not in best or b > best[a][0] or (b == best[a][0] and not more):
                best[a] = (b, term)
        return [t for a, (b, t) in best.items() if not any(x <= a and b <= y for x, y in covered)], plain.count(" ") - 1

    def score(self, text: str | None) -> float:
        hits, words = self.hits(text)
        weights = dict(self.model.terms)
        return squash(self.model, sum(weights[h] for h in hits), words)


_LEET_SIGNS = re.compile(r"[0-9@$!|+]")


def density(weight: float, words: int) -> float:
    """Weighted hits by length: long texts need more of them, by the root so that a passage still tells."""
    return math.log1p(8 * weight / math.sqrt(max(words, 1)))


def squash(model: Model, weight: float, words: int) -> float:
    return 1 / (1 + math.exp(-max(-30.0, min(30.0, model.bias + model.slope * density(weight, words)))))


def hits_of(rows: DataFrame, terms: dict[str, float]) -> DataFrame:
    """doc_id, toxic, hits (terms found), n_words of labelled rows."""
    model = Model(tuple(terms.items()))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matcher = Matcher(model)
        for batch in batches:
            found = [matcher.hits(t) for t in batch["text"].to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [batch["doc_id"].cast(pa.int64()), batch["toxic"].cast(pa.int32()), pa.array([h for h, _ in found], pa.list_(pa.string())), pa.array([n for _, n in found], pa.int64())],
                ["doc_id", "toxic", "hits", "n_words"],
            )

    return rows.select("doc_id", "toxic", "text").mapInArrow(common.lean(run, SLICE), "doc_id long, toxic int, hits array<string>, n_words long")


def entries_of(plain: str) -> set[str]:
    """The words of a prepared text and, with a star, their longer beginnings."""
    words = set(plain.split())
    return words | {f"{w[:k]}*" for w in words for k in range(LEAST_PREFIX, len(w))}


def log_odds(pos: int, neg: int, positive: int, negative: int) -> float:
    return math.log(((pos + 0.5) / (positive + 1)) / ((neg + 0.5) / (negative + 1)))


def learned(rows: DataFrame) -> dict[str, float]:
    """Terms of labelled rows (toxic, text) with the weight their log-odds give; only those with support reach the driver."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matcher = Matcher(Model(()))
        pos, neg = Counter(), Counter()

        def handed() -> pa.RecordBatch:
            names = list(pos.keys() | neg.keys())
            out = pa.RecordBatch.from_arrays([pa.array(names, pa.string()), pa.array([pos[t] for t in names], pa.int64()), pa.array([neg[t] for t in names], pa.int64())], ["entry", "pos", "neg"])
            pos.clear()
            neg.clear()
            return out

        for batch in batches:
            for text, toxic in zip(batch["text"].to_pylist(), batch["toxic"].to_pylist(), strict=True):
                # the empty entry counts the texts
                (pos if toxic == 1 else neg).update(entries_of(matcher.prepared(text or "")) | {""})
                if len(pos) + len(neg) > HELD_ENTRIES:
                    yield handed()
        yield handed()

    counts = rows.select("toxic", "text").mapInArrow(common.lean(run, SLICE), "entry string, pos long, neg long").groupBy("entry").agg(F.sum("pos").alias("pos"), F.sum("neg").alias("neg"))
    held = common.materialise(counts.where(f"entry = '' or pos >= {SUPPORT}"), "terms")
    texts = held.where("entry = ''").first()
    if texts is None:
        return {}
    odds = F.log((F.col("pos") + 0.5) / (texts.pos + 1)) - F.log((F.col("neg") + 0.5) / (texts.neg + 1))
    some = {r.entry: (r.pos, r.neg) for r in held.where("entry <> ''").where(odds >= LEAST_ODDS).collect()}
    common.drop_table(held)
    return choose(some, texts.pos, texts.neg)


def choose(counts: dict[str, tuple[int, int]], positive: int, negative: int) -> dict[str, float]:
    """Of entries (pos, neg) those that say something of their own.

    A beginning that no more texts hold than a longer entry gives way to that; one that tells no more than a
    shorter one kept does too.
    """
    longer: dict[str, set[tuple[int, int]]] = {}
    for entry, held in counts.items():
        bare = entry.removesuffix("*")
        for k in range(LEAST_PREFIX, len(bare) + (bare == entry)):
            longer.setdefault(bare[:k], set()).add(held)
    kept: dict[str, float] = {}
    for entry in sorted(counts, key=lambda e: (len(e.removesuffix("*")), e)):
        bare = entry.removesuffix("*")
        odds = log_odds(*counts[entry], positive, negative)
        if odds < LEAST_ODDS or counts[entry][0] < SUPPORT or bare != entry and counts[entry] in longer.get(bare, ()):
            continue
        if all(kept.get(f"{bare[:k]}*", -math.inf) < odds for k in range(LEAST_PREFIX, len(bare) + 1)):
            kept[entry] = odds
    return {entry: min(odds / 4, 1.5) for entry, odds in kept.items()}


def fit(docs: DataFrame, labels: DataFrame, sample_rows: int = 10_000, terms: dict[str, float] | None = None) -> Model:
    """A model from docs (doc_id, text) and labels (doc_id, toxic); held-out rows are never read.

    At most sample_rows labels 1 and as many labels 0 are used, by least crc32 of doc_id: a stated bound,
    for only terms, counts by term and two numbers are learned. So the labels sent to every executor are few,
    and texts stay where they are. Null labels are left out; of a doc_id labelled twice the larger label
    counts; with no labels at all the weights known beforehand stand. Terms learned from the rows come beside
    those of terms, whose weights are a prior.
    """
    terms = TERMS if terms is None else terms
    known = labels.where("toxic is not null and doc_id is not null").where(~held_out()).groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic"))
    order = [F.crc32(F.col("doc_id").cast("string").cast("binary")), F.col("doc_id")]
    picked = known.where("toxic = 1").orderBy(*order).limit(sample_rows).unionByName(known.where("toxic <> 1").orderBy(*order).limit(sample_rows))
    told = docs.select("doc_id", "text").join(F.broadcast(picked), "doc_id")
    terms = learned(told) | terms
    rows = hits_of(told, terms).select("hits", "n_words", "toxic").collect()
    return fit_rows([(r.hits, r.n_words, int(r.toxic == 1)) for r in rows], terms)


def fit_rows(rows: Iterable[tuple[list[str], int, int]], terms: dict[str, float]) -> Model:
    """Weights by smoothed log-odds of a term's presence; bias and slope by Newton steps."""
    rows = list(rows)
    positive = sum(1 for r in rows if r[2] == 1)
    negative = len(rows) - positive
    if not positive or not negative:
        return Model(tuple(terms.items()))
    in_pos, in_neg = dict.fromkeys(terms, 0), dict.fromkeys(terms, 0)
    for hits, _, label in rows:
        for t in set(hits):
            (in_pos if label == 1 else in_neg)[t] += 1
    weights = {}
    for t, prior in terms.items():
        seen = in_pos[t] + in_neg[t]
        odds = log_odds(in_pos[t], in_neg[t], positive, negative)
        trust = seen / (seen + 20)
        weights[t] = max(0.0, trust * min(odds / 4, 1.5) + (1 - trust) * prior)
    model = Model(tuple(weights.items()))
    x = [density(sum(weights[h] for h in hits), n) for hits, n, _ in rows]
    y = [float(label == 1) for _, _, label in rows]
    bias, slope = model.bias, model.slope
    ridge = 1.0
    for _ in range(30):
        g0 = g1 = 0.0
        h00 = h01 = h11 = 1e-9
        for a, b in zip(x, y, strict=True):
            p = 1 / (1 + math.exp(-max(-30.0, min(30.0, bias + slope * a))))
            d, w = b - p, p * (1 - p)
            g0, g1 = g0 + d, g1 + d * a
            h00, h01, h11 = h00 + w, h01 + w * a, h11 + w * a * a
        g1 -= ridge * (slope - 4.0)
        h11 += ridge
        det = h00 * h11 - h01 * h01
        step0, step1 = (h11 * g0 - h01 * g1) / det, (h00 * g1 - h01 * g0) / det
        bias, slope = bias + max(-2.0, min(2.0, step0)), slope + max(-2.0, min(2.0, step1))
        if abs(step0) + abs(step1) < 1e-6:
            break
    return Model(model.terms, model.exceptions, bias, slope)


def score(docs: DataFrame, model: Model, keep: list[str] | None = None) -> DataFrame:
    """doc_id, n_words, n_hits, score (0 to 1) of every whole text; null and empty texts have no hits.

    keep: columns of docs to return, in place of doc_id; one that is called like a result is left out.
    """
    told = {"n_words": pa.int64(), "n_hits": pa.int64(), "score": pa.float64()}
    kept = [c for c in (keep or ["doc_id"]) if c not in told]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matcher, weights = Matcher(model), dict(model.terms)
        for batch in batches:
            found = [matcher.hits(t) for t in batch["text"].to_pylist()]
            results = [[n for _, n in found], [len(h) for h, _ in found], [squash(model, sum(weights[t] for t in h), n) for h, n in found]]
            yield pa.RecordBatch.from_arrays([*[batch[c] for c in kept], *[pa.array(r, t) for r, t in zip(results, told.values(), strict=True)]], [*kept, *told])

    needed = docs.select(*dict.fromkeys([*kept, "text"]))
    fields = [f for f in docs.select(*kept).schema.fields]
    schema = StructType([*fields, StructField("n_words", LongType()), StructField("n_hits", LongType()), StructField("score", DoubleType())])
    return needed.mapInArrow(common.lean(run, SLICE), schema)


def held_out() -> F.Column:
    return F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0


def op4_toxicity_lexicon(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every whole text of documents, by a model fitted on the labelled rows that aren't held out."""
    docs = common.table(spark, sf_dir, "documents")
    model = fit(docs, common.table(spark, sf_dir, "labels"))
    return score(docs, model).select(
        "doc_id", F.coalesce(held_out(), F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), "n_words", "n_hits",
    )
