"""Language identification with interpolated Kneser-Ney character language models.

One model a language over padded lower-case words; a model is, for each order, a sorted
array of hashed character n-grams with discounted probabilities and a sorted array of
hashed contexts with back-off weights.  A text goes to the language of the lowest
cross-entropy a character; the score is a calibrated posterior.  ``accepted`` is false
where the cross-entropy is far above what the language's own texts show (calibrated
rejection) or where there is no letter.

Models are fitted on a bounded sample: about ``SAMPLE_DOCS`` documents or ``SAMPLE_BYTES`` of
text a language, whichever is less, chosen by a hash of id and text, of those that are not
held out.  Equal rows (same id and text) are drawn together and count once; null ids take
part like others.  A language's model is fitted by one task and calibrated by tasks; what
the driver sees are models and one row of entropies a calibration document.  Every document
is scored over its whole text, in slices of ``SLICE_BYTES``, new words in blocks of
``BLOCK_CHARS``.  Of languages with equal cross-entropy the first in order of name wins.
Null text or text without a letter: ``und``, score 0, not accepted.  One row out for each
row in, repeated rows too; an empty table gives none.  Columns that a caller's table already
has are kept by ``accepted``; ``identify`` replaces those of its own names.
"""

from __future__ import annotations

import math
import uuid
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, DoubleType, StringType, StructField, StructType

from . import common

ORDER = 5
SAMPLE_DOCS = 1500
SAMPLE_BYTES = 16 << 20
CALIBRATION_DOCS = 400
LETTERS = r"\p{L}+"
MULTIPLIER = np.uint64(0x9E3779B97F4A7C15)
SLICE_BYTES = 2 << 20
BLOCK_CHARS = 1 << 16
MEMO_WORDS = 60_000
MEMO_CHARS = 64
START, END = 1, 2
ADDED = ["lang_pred", "score", "bits_per_char", "accepted"]


def _hash(columns: list[np.ndarray]) -> np.ndarray:
    h = np.full(len(columns[0]), np.uint64(len(columns)), np.uint64)
    for c in columns:
        h = (h ^ c.astype(np.uint64)) * MULTIPLIER
        h ^= h >> np.uint64(32)
    return h


def padded(words: list[str], order: int) -> tuple[np.ndarray, np.ndarray]:
    """Code points of all words, each behind order - 1 start marks and before an end mark;
    positions of the characters to predict, and how many of each word's."""
    lead = chr(START) * (order - 1)
    text = "".join(f"{lead}{w}{chr(END)}" for w in words)
    codes = np.frombuffer(text.encode("utf-32-le"), np.uint32)
    sizes = np.fromiter(map(len, words), np.int64, len(words)) + 1
    begins = np.cumsum(sizes + order - 1) - sizes
    at = np.repeat(begins - (np.cumsum(sizes) - sizes), sizes) + np.arange(sizes.sum())
    return codes, at, sizes


def _look(keys: np.ndarray, values: np.ndarray, wanted: np.ndarray, missing: float) -> np.ndarray:
    if not len(keys):
        return np.full(len(wanted), missing)
    i = np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)
    return np.where(keys[i] == wanted, values[i], missing)


@dataclass
class KneserNey:
    """Interpolated Kneser-Ney model of one language in sorted hash arrays."""

    order: int
    alphabet: int
    grams: list[tuple[np.ndarray, np.ndarray]] = field(default_factory=list)
    contexts: list[tuple[np.ndarray, np.ndarray]] = field(default_factory=list)

    def packed(self) -> dict:
        """The arrays one behind the other in one binary, and their lengths."""
        arrays = [x for pair in (*self.grams, *self.contexts) for x in pair]
        return {"order": self.order, "alphabet": self.alphabet, "lengths": [len(x) for x in arrays], "data": b"".join(x.tobytes() for x in arrays)}

    @classmethod
    def unpacked(cls, order: int, alphabet: int, lengths: list[int], data: bytes) -> KneserNey:
        ends = np.cumsum(lengths)
        arrays = [np.frombuffer(data, (np.uint64, np.float64)[i % 2], n, 8 * int(e - n)) for i, (n, e) in enumerate(zip(lengths, ends, strict=True))]
        pairs = list(zip(arrays[::2], arrays[1::2], strict=True))
        return cls(order, alphabet, pairs[:order], pairs[order:])

    @classmethod
    def fit(cls, words: list[str], counts: np.ndarray, order: int = ORDER) -> KneserNey:
        codes, at, sizes = padded(words, order)
        window = np.stack([codes[at - k] for k in range(order - 1, -1, -1)], 1)
        full, where = np.unique(window, axis=0, return_inverse=True)
        amount = np.bincount(where.ravel(), np.repeat(counts, sizes).astype(float))
        model = cls(order, len(np.unique(full[:, -1])) + 1)
        for k in range(1, order + 1):
            if k < order:  # how many different characters stand before the gram
                wider = np.unique(full[:, order - k - 1 :], axis=0)
                grams, where = np.unique(wider[:, 1:], axis=0, return_inverse=True)
                c = np.bincount(where.ravel()).astype(float)
            else:
                grams, c = full, amount
            ones, twos = (c == 1).sum(), (c == 2).sum()
            discount = ones / (ones + 2 * twos) if ones and twos else 0.5
            context = _hash(list(grams[:, :-1].T)) if k > 1 else np.zeros(len(grams), np.uint64)
            keys, of = np.unique(context, return_inverse=True)
            total, kinds = np.bincount(of, c), np.bincount(of)
            gram_keys = _hash(list(grams.T))
            turn = np.argsort(gram_keys)
            model.grams.append((gram_keys[turn], (np.maximum(c - discount, 0) / total[of])[turn]))
            model.contexts.append((keys, discount * kinds / total))
        return model

    def log2(self, window: np.ndarray) -> np.ndarray:
        """log2 probability of the last character of each row, given those before."""
        p = np.full(len(window), 1.0 / self.alphabet)
        for k in range(1, self.order + 1):
            cols = [window[:, self.order - k + j] for j in range(k)]
            back = _look(*self.contexts[k - 1], _hash(cols[:-1]) if k > 1 else np.zeros(len(window), np.uint64), 1.0)
            p = _look(*self.grams[k - 1], _hash(cols), 0.0) + back * p
        return np.log2(p)


@dataclass
class Identifier:
    languages: list[str]
    models: list[KneserNey]
    sharpness: float = 1.0
    level: list[float] = field(default_factory=list)
    spread: list[float] = field(default_factory=list)
    memo: common.Memo = field(default_factory=lambda: common.Memo(MEMO_WORDS), repr=False)

    def _bits_of_words(self, words: list[str]) -> np.ndarray:
        """Words x languages: log2 probability of a whole word with its end.  Blocks of words
        are padded together, and positions are scored a block at a time, so a word of any
        length costs no more than its own characters."""
        out = np.zeros((len(words), len(self.models)))
        block, size, at = [], 0, 0
        for k, w in enumerate(words):
            block.append(w)
            size += len(w) + 1
            if size < BLOCK_CHARS and k < len(words) - 1:
                continue
            codes, where, sizes = padded(block, ORDER)
            of_word = np.repeat(np.arange(len(block)), sizes)
            for a in range(0, len(where), BLOCK_CHARS):
                own = where[a : a + BLOCK_CHARS]
                window = np.stack([codes[own - j] for j in range(ORDER - 1, -1, -1)], 1)
                _, first, of = np.unique(_hash(list(window.T)), return_index=True, return_inverse=True)
                window = window[first]
                for j, m in enumerate(self.models):
                    out[at : at + len(block), j] += np.bincount(of_word[a : a + BLOCK_CHARS], m.log2(window)[of], len(block))
            block, size, at = [], 0, k + 1
        return out

    def cross_entropies(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """Bits a character under each language, and characters; 0 characters where no letter is."""
        import regex

        letters = regex.compile(LETTERS)
        place: dict[str, int] = {}

        def words(text: str):
            return letters.findall(text.lower()) if len(text) < SLICE_BYTES else (m.group() for m in letters.finditer(text.lower()))

        found = [np.fromiter((place.setdefault(w, len(place)) for w in words(t)), np.int64) if t else np.zeros(0, np.int64) for t in texts]
        bits, chars = np.zeros((len(texts), len(self.models))), np.zeros(len(texts))
        if place:
            distinct = list(place)
            known = self.memo.recall(distinct)
            new = [w for w, b in zip(distinct, known, strict=True) if b is None]
            fresh = dict(zip(new, (r.tobytes() for r in self._bits_of_words(new)), strict=True))
            self.memo.turn()
            self.memo.update((w, b) for w, b in fresh.items() if len(w) <= MEMO_CHARS)
            data = b"".join([fresh[w] if b is None else b for w, b in zip(distinct, known, strict=True)])
            per_word = np.frombuffer(data, np.float64).reshape(len(distinct), -1)
            sizes = np.fromiter(map(len, distinct), np.float64, len(distinct)) + 1
            for i, index in enumerate(found):
                if len(index):
                    times = np.bincount(index) if len(index) > len(distinct) else None
                    bits[i] = -(times @ per_word[: len(times)] if times is not None else per_word[index].sum(0))
                    chars[i] = sizes[index].sum()
        return bits / np.maximum(chars, 1)[:, None], chars

    def calibrate(self, entropies: np.ndarray, chars: np.ndarray, true: np.ndarray) -> None:
        """Sharpness of the posterior by likelihood, and the level and spread of each language's own texts."""
        best = (math.inf, 1.0)
        for sharpness in (0.05, 0.1, 0.2, 0.5, 1.0, 2.0, 5.0):
            self.sharpness = sharpness
            p = self.posterior(entropies, chars)[np.arange(len(true)), true]
            best = min(best, (-np.log(np.maximum(p, 1e-12)).sum(), sharpness))
        self.sharpness = best[1]
        for k in range(len(self.languages)):
            own = entropies[(true == k) & (chars > 0), k]
            length = chars[(true == k) & (chars > 0)]
            self.level.append(float(np.median(own)) if len(own) else 0.0)
            # spread of one character's worth, from texts of any length
            self.spread.append(float(np.sqrt(np.mean((own - self.level[-1]) ** 2 * length))) if len(own) else math.inf)

    def posterior(self, entropies: np.ndarray, chars: np.ndarray) -> np.ndarray:
        z = -(entropies - entropies.min(1, keepdims=True)) * (self.sharpness * np.minimum(chars, 1000))[:, None]
        e = np.exp(z)
        return e / e.sum(1, keepdims=True)

    def predict(self, texts: list[str | None], tolerance: float = 8.0) -> tuple[list[str], np.ndarray, np.ndarray, np.ndarray]:
        """Language, score, bits a character and acceptance of each text."""
        if not self.models:
            return ["und"] * len(texts), np.zeros(len(texts)), np.zeros(len(texts)), np.zeros(len(texts), bool)
        entropies, chars = self.cross_entropies(texts)
        best = entropies.argmin(1)
        low = entropies[np.arange(len(best)), best]
        some = chars > 0
        score = np.where(some, self.posterior(entropies, chars)[np.arange(len(best)), best], 0.0)
        level, spread = np.array(self.level), np.array(self.spread)
        # the wider of two margins: chance in short texts, and a fixed share of the level
        margin = np.maximum(tolerance * spread[best] / np.sqrt(np.maximum(chars, 1)), 0.75 * level[best])
        accepted = some & (low <= level[best] + margin)
        return [self.languages[b] if s else "und" for b, s in zip(best, some, strict=True)], score, low * some, accepted


def _word_counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    common.vacate()
    import regex

    words = regex.compile(LETTERS).finditer
    for whole in batches:
        for batch in common.byte_slices(whole, "text", SLICE_BYTES):
            counts: dict[tuple[str, str], int] = {}
            for lang, text in zip(common.column(batch, "lang").to_pylist(), common.column(batch, "text").to_pylist(), strict=True):
                for m in words(text.lower()):
                    key = (lang, m.group())
                    counts[key] = counts.get(key, 0) + 1
            yield pa.RecordBatch.from_arrays([pa.array([k[0] for k in counts], pa.string()), pa.array([k[1] for k in counts], pa.string()), pa.array(list(counts.values()), pa.int64())], names=["lang", "word", "n"])


def sample(labelled: DataFrame, per_language: int, bytes_per_language: int = SAMPLE_BYTES) -> DataFrame:
    """About ``per_language`` rows or ``bytes_per_language`` of text of each lang, whichever
    is less, by a hash of id and text: a bounded sample.  Equal rows count once."""
    sizes = F.sum(F.octet_length("text"))
    rates = labelled.groupBy("lang").agg(F.least(F.lit(float(per_language)) / F.count("*"), F.lit(float(bytes_per_language)) / sizes).alias("rate"))
    part = F.pmod(F.xxhash64("doc_id", "text", F.lit("language")), F.lit(1 << 20)) / float(1 << 20)
    # one row a language; broadcast where that was counted, so that texts need no exchange
    rates = F.broadcast(rates) if rates.count() <= 10_000 else rates
    return labelled.join(rates, "lang").where(part < F.col("rate")).dropDuplicates(["lang", "doc_id", "text"]).drop("rate")


def _fitted(table: pa.Table) -> pa.Table:
    """The packed model of one language from its rows of lang, word, n."""
    rows = table.sort_by("word")
    model = KneserNey.fit(rows["word"].to_pylist(), rows["n"].to_numpy()).packed()
    return pa.table([pa.array([rows["lang"][0].as_py()]), pa.array([model["order"]], pa.int32()), pa.array([model["alphabet"]], pa.int32()), pa.array([model["lengths"]], pa.list_(pa.int64())), pa.array([model["data"]], pa.binary())], names=["lang", "order", "alphabet", "lengths", "data"])


def fit(docs: DataFrame, per_language: int = SAMPLE_DOCS, calibration: int = CALIBRATION_DOCS) -> Identifier:
    """Fits models on rows of ``docs`` (doc_id, text, lang) with text, lang and a letter."""
    spark = docs.sparkSession
    labelled = docs.where("text is not null and lang is not null")
    counted = sample(labelled, per_language).select("lang", "text").mapInArrow(_word_counts, "lang string, word string, n long")
    words = counted.groupBy("lang", "word").agg(F.sum("n").alias("n"))
    # one task a language, of a size that the sample bounds; models are the driver's only rows
    models = words.groupBy("lang").applyInArrow(_fitted, "lang string, order int, alphabet int, lengths array<long>, data binary").collect()
    models.sort(key=lambda r: r["lang"])
    found = Identifier([r["lang"] for r in models], [KneserNey.unpacked(r["order"], r["alphabet"], r["lengths"], bytes(r["data"])) for r in models])
    if found.models:
        read = _reader(spark, found)

        def measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held = read()
            for whole in batches:
                for batch in common.byte_slices(whole, "text", SLICE_BYTES):
                    bits, chars = held.cross_entropies(common.column(batch, "text").to_pylist())
                    yield pa.RecordBatch.from_arrays([common.column(batch, "lang"), pa.array(list(bits), pa.list_(pa.float64())), pa.array(chars)], names=["lang", "bits", "chars"])

        # one short row a document of the sample
        rows = sample(labelled, calibration).where(F.col("lang").isin(found.languages)).select("lang", "text").mapInArrow(measure, "lang string, bits array<double>, chars double").where("chars > 0").collect()
        rows.sort(key=lambda r: (r["lang"], r["chars"], r["bits"]))
        if rows:
            place = {lang: k for k, lang in enumerate(found.languages)}
            found.calibrate(np.array([r["bits"] for r in rows]), np.array([r["chars"] for r in rows]), np.array([place[r["lang"]] for r in rows]))
    return found


def _reader(spark: SparkSession, identifier: Identifier) -> Callable[[], Identifier]:
    """A function for tasks that gives the broadcast identifier, unpacked once a process; its
    arrays are views of the packed bytes, whose size the sample bounds."""
    rest = (identifier.languages, identifier.sharpness, identifier.level, identifier.spread)
    held, key = spark.sparkContext.broadcast(([m.packed() for m in identifier.models], rest)), uuid.uuid4().hex

    def build() -> Identifier:
        models, (languages, sharpness, level, spread) = held.value
        return Identifier(languages, [KneserNey.unpacked(**m) for m in models], sharpness, level, spread)

    return lambda: common.resident(key, build)


def identify(docs: DataFrame, identifier: Identifier) -> DataFrame:
    """All columns of ``docs`` and lang_pred, score, bits_per_char, accepted, which replace
    columns of these names."""
    return _identified(docs, identifier, ADDED)


def _identified(docs: DataFrame, identifier: Identifier, names: list[str]) -> DataFrame:
    read = _reader(docs.sparkSession, identifier)
    taken = {n.lower() for n in names}
    kept = [f for f in docs.schema if f.name.lower() not in taken]
    schema = StructType([*kept, *(StructField(n, t) for n, t in zip(names, (StringType(), DoubleType(), DoubleType(), BooleanType()), strict=True))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = read()
        for whole in batches:
            for batch in common.byte_slices(whole, "text", SLICE_BYTES):
                lang, score, bits, accepted = held.predict(common.column(batch, "text").to_pylist())
                yield pa.RecordBatch.from_arrays([*(common.column(batch, f.name) for f in kept), pa.array(lang, pa.string()), pa.array(score, pa.float64()), pa.array(bits, pa.float64()), pa.array(accepted, pa.bool_())], names=[*(f.name for f in kept), *names])

    return docs.mapInArrow(run, schema)


def training_rows(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", "text", "lang").where(~common.held_out(F.col("doc_id")))


def accepted(docs: DataFrame) -> DataFrame:
    """Rows of ``docs`` whose language is accepted, with the columns and values they came with."""
    names = [common.free_name(docs, n) for n in ADDED]
    return _identified(docs, fit(training_rows(docs)), names).where(F.col(names[3])).select(*docs.columns)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    identifier = fit(training_rows(docs))
    rows = identify(docs.select("doc_id", "text"), identifier)
    return rows.select("doc_id", common.held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score", "bits_per_char", "accepted")
