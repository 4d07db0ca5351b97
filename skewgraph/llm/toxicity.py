"""Toxicity by weak supervision.

Voters: induced lexicon terms (words and word beginnings that labelled toxic texts hold
significantly more often), a fixed list of insults, patterns of direct address, shouting
and repeated marks, two or three different hits, and a voter for texts in which no term occurs; the
given label is one more voter.  A generative label model estimates by EM each voter's
propensities under both classes, the label's among them (from a start and a prior of
``LABEL_DOCS`` documents), and the class balance, then from the conditional agreement of
voters how strongly they depend on each other, and discounts dependent ones.  A linear
classifier over the terms and patterns is trained on the posterior labels and scores every
whole text.

Fitted on a bounded sample: about ``SAMPLE_DOCS`` labelled documents and ``SAMPLE_BYTES`` of
text at most that are not held out, both classes at the same rate, so class balance and bias
are those of all labelled rows at every size.  A doc_id labelled several times is toxic if
one label is; labels without an id or a toxic mark teach nothing; equal rows (same id and
text) count once, different texts of one id each.  Null and empty texts get the score of a
text without any term.  One row out for each row in, repeated rows too; an empty table gives
none, and without both classes among the labels the fixed list decides.  ``clean`` keeps all
columns and values of the caller's table; ``score`` replaces those of its own names.
"""

from __future__ import annotations

import math
import re
import uuid
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, IntegerType, StructField, StructType

from . import common

SAMPLE_DOCS = 16_000
SAMPLE_BYTES = 128 << 20
MAX_TERMS = 4_000
BEGINNINGS = (4, 5, 6, 7)
SLICE_BYTES = 1 << 20
MEMO_WORDS = 100_000
MEMO_CHARS = 64
THRESHOLD = 0.3
HITS = (2, 3)
LABEL_FIRE = (0.02, 0.9)  # start: chance that a clean and a toxic text carries the label toxic
LABEL_DOCS = 50

# Common English insults.
INSULTS = frozenset("idiot idiots moron morons stupid loser losers scum trash pathetic worthless disgusting clown dumb fool jerk garbage vermin".split())
WORD = re.compile(r"[^\W\d_]+")
PATTERNS = {
    "address": re.compile(r"\b(?:you|your|you're|u|du|tu|vous|eres)\s+(?:are\s+|bist\s+|es\s+|êtes\s+|un\s+)?(?:an?\s+|such\s+|so\s+)?(?:" + "|".join(sorted(INSULTS)) + r")\b", re.I),
    "shout": re.compile(r"\b[A-Z]{4,}(?:\s+[A-Z]{4,}){3,}\b"),
    "marks": re.compile(r"!{3,}|[?!]{4,}"),
}


def words_of(text: str | None) -> set[str]:
    if not text:
        return set()
    return set(WORD.findall(text.lower())) if len(text) < SLICE_BYTES else {m.group() for m in WORD.finditer(text.lower())}


def terms_of(word: str) -> list[str]:
    """The word itself and its beginnings, told apart by a trailing star."""
    return [word, *(word[:n] + "*" for n in BEGINNINGS if len(word) >= n)]


def _term_counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    common.vacate()
    for whole in batches:
        for batch in common.byte_slices(whole, "text", 8 * SLICE_BYTES):
            counts: dict[str, list[int]] = {}
            for text, toxic in zip(common.column(batch, "text").to_pylist(), common.column(batch, "toxic").to_pylist(), strict=True):
                for term in {t for w in words_of(text) for t in terms_of(w)}:
                    counts.setdefault(term, [0, 0])[bool(toxic)] += 1
            yield pa.RecordBatch.from_arrays([pa.array(list(counts), pa.string()), pa.array([c[1] for c in counts.values()], pa.int64()), pa.array([c[0] for c in counts.values()], pa.int64())], names=["term", "toxic", "clean"])


def select_terms(counts: DataFrame, n_toxic: int, n_clean: int, most: int = MAX_TERMS) -> list[str]:
    """Terms more toxic than chance, after a correction for how many terms there are."""
    if not n_toxic or not n_clean:
        return []
    p = n_toxic / (n_toxic + n_clean)
    number = max(2, counts.count())
    n, k = F.col("toxic") + F.col("clean"), F.col("toxic")
    kept = counts.where((k >= 3) & (k / n >= F.lit(max(0.7, min(0.95, 2 * p)))))
    kept = kept.withColumn("evidence", k * F.log(k / n / p) + F.when(k < n, (n - k) * F.log((n - k) / n / (1 - p))).otherwise(0.0))
    rows = kept.where(F.col("evidence") > math.log(number) + 2).orderBy(F.col("evidence").desc(), "term").limit(most).collect()
    return [r["term"] for r in rows]


class Votes:
    """Which voters fire on which kinds of documents: places in a sparse matrix of 0 and 1,
    and how many documents are of each kind."""

    def __init__(self, fired: list[frozenset], amount: list[int], voters: int):
        self.n, self.m, self.amount = len(fired), voters, np.array(amount, float)
        self.rows = np.repeat(np.arange(self.n), [len(f) for f in fired])
        self.cols = np.array([i for f in fired for i in sorted(f)], np.int64)

    def per_voter(self, weight: np.ndarray) -> np.ndarray:
        """Summed weight of the documents that each voter fires on."""
        return np.bincount(self.cols, (weight * self.amount)[self.rows], self.m)

    def per_kind(self, value: np.ndarray) -> np.ndarray:
        """Summed value of the voters that fire on each kind."""
        return np.bincount(self.rows, value[self.cols], self.n)

    def together(self, weight: np.ndarray, block: int = 1024) -> np.ndarray:
        """Summed weight of the documents on which two voters both fire."""
        total = np.zeros((self.m, self.m))
        root = np.sqrt(weight * self.amount)
        for a in range(0, self.n, block):
            lo, hi = np.searchsorted(self.rows, (a, a + block))
            dense = np.zeros((min(block, self.n - a), self.m), np.float32)
            dense[self.rows[lo:hi] - a, self.cols[lo:hi]] = root[self.rows[lo:hi]]
            total += dense.T @ dense
        return total


@dataclass
class LabelModel:
    """Naive-Bayes label model with propensities by class, and weights against dependence."""

    prior: float
    fire: np.ndarray  # voters x 2: chance to vote under class 0 and 1
    weight: np.ndarray
    polarity: np.ndarray
    label_fire: tuple[float, float] = LABEL_FIRE

    @classmethod
    def fit(cls, votes: Votes, polarity: np.ndarray, labels: np.ndarray, rounds: int = 20) -> LabelModel:
        """``votes`` for the voter's polarity or abstentions; ``labels``: the label voter's."""
        many = votes.amount
        post = np.where(labels == 1, LABEL_FIRE[1], 1 - LABEL_FIRE[1])
        model = cls(0.2, np.full((votes.m, 2), 0.1), np.ones(votes.m), polarity)
        for turn in range(rounds):
            model.prior = float(np.clip((post * many).sum() / many.sum(), 0.01, 0.99))
            said = []
            for k, r in enumerate((1 - post, post)):
                of_class = (r * many).sum()
                model.fire[:, k] = (votes.per_voter(r) + 0.1) / (of_class + 1.0)
                said.append(float(((r * many * labels).sum() + LABEL_DOCS * LABEL_FIRE[k]) / (of_class + LABEL_DOCS)))
            model.label_fire = tuple(np.clip(said, 1e-3, 1 - 1e-3))
            # a voter never argues against its own polarity
            wrong = (model.fire[:, 1] - model.fire[:, 0]) * polarity < 0
            model.fire[wrong] = model.fire[wrong].mean(1, keepdims=True)
            if turn == rounds // 2:
                model.weight = 1 / (1 + cls.dependence(votes, post))
            clean, toxic = model.label_fire
            post = model.posterior(votes, np.log(np.where(labels == 1, toxic / clean, (1 - toxic) / (1 - clean))))
        return model

    @staticmethod
    def dependence(votes: Votes, post: np.ndarray) -> np.ndarray:
        """For each voter the summed positive correlation with others within the classes."""
        total = np.zeros((votes.m, votes.m))
        for r in (1 - post, post):
            weight = max((r * votes.amount).sum(), 1e-9)
            mean = votes.per_voter(r) / weight
            total += votes.together(r) - weight * np.outer(mean, mean)
        sd = np.sqrt(np.maximum(np.diag(total), 1e-9))
        rho = np.clip(total / np.outer(sd, sd), 0, 1)
        rho[rho < 0.2] = 0
        np.fill_diagonal(rho, 0)
        return rho.sum(1)

    def posterior(self, votes: Votes, given: np.ndarray | float = 0.0) -> np.ndarray:
        """P(toxic); ``given``: log-odds of the label voter, 0 where it is silent."""
        on = np.log(self.fire[:, 1] / self.fire[:, 0])
        off = np.log((1 - self.fire[:, 1]) / (1 - self.fire[:, 0]))
        z = math.log(self.prior / (1 - self.prior)) + votes.per_kind(self.weight * (on - off)) + (self.weight * off).sum() + given
        return 1 / (1 + np.exp(-np.clip(z, -50, 50)))


def fit_linear(x: Votes, y: np.ndarray, ridge: float = 1e-3, rounds: int = 400, rate: float = 0.5) -> tuple[np.ndarray, float]:
    """Logistic regression on soft labels by accelerated gradient steps."""
    n, mean = x.amount.sum(), (y * x.amount).sum() / x.amount.sum()
    w, b = np.zeros(x.m), float(np.log((mean + 1e-3) / (1 - mean + 1e-3)))
    v, vb = w.copy(), b
    for turn in range(rounds):
        g = 1 / (1 + np.exp(-np.clip(x.per_kind(v) + vb, -50, 50))) - y
        w2, b2 = v - rate * (x.per_voter(g) / n + ridge * v), vb - rate * (g * x.amount).sum() / n
        k = turn / (turn + 3)
        v, vb = w2 + k * (w2 - w), b2 + k * (b2 - b)
        w, b = w2, b2
    return w, b


@dataclass
class ToxicityModel:
    terms: list[str]
    weights: np.ndarray  # terms, insults, patterns, none
    bias: float
    label_model: LabelModel | None = None

    def __post_init__(self):
        self.index = {t: i for i, t in enumerate(self.terms)}
        self.memo = common.Memo(MEMO_WORDS)

    def features(self, texts: list[str | None]) -> list[set[int]]:
        """Indices of the voters that fire on each text."""
        n = len(self.terms)
        found = [words_of(t) for t in texts]
        hot: dict[str, tuple[int, ...]] = {}
        distinct = list(set().union(*found))
        for w, hits in zip(distinct, self.memo.recall(distinct), strict=True):
            if hits is None:
                hits = (*(self.index[t] for t in terms_of(w) if t in self.index), *([n] if w in INSULTS else []))
                if len(w) <= MEMO_CHARS:
                    self.memo[w] = hits
            if hits:
                hot[w] = hits
        self.memo.turn()
        keys, out, after = set(hot), [], n + 1 + len(PATTERNS)
        for text, words in zip(texts, found, strict=True):
            hits = keys & words
            fired = {i for w in hits for i in hot[w]}
            fired.update(n + 1 + k for k, p in enumerate(PATTERNS.values()) if text and p.search(text))
            fired.update(after + k for k, least in enumerate(HITS) if len(hits) >= least)
            if not hits:
                fired.add(after + len(HITS))
            out.append(fired)
        return out

    def score(self, texts: list[str | None]) -> np.ndarray:
        z = np.array([self.bias + sum(self.weights[i] for i in sorted(f)) for f in self.features(texts)])
        return 1 / (1 + np.exp(-np.clip(z, -50, 50)))


def training_rows(docs: DataFrame, labels: DataFrame, limit: int = SAMPLE_DOCS, most_bytes: int = SAMPLE_BYTES) -> DataFrame:
    """text, toxic of a bounded sample of labelled rows that are not held out, toxic ones in their share."""
    rows = labels.where("toxic is not null and doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id"), (F.col("toxic") > 0).cast("int").alias("toxic"))
    rows = rows.where(~common.held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    share = lambda *of: F.pmod(F.xxhash64(*of, F.lit("toxicity")), F.lit(1 << 20)) / float(1 << 20)
    chosen = rows.where(share("doc_id") < limit / max(1, rows.count()))
    # at most ``limit`` rows or so: of a size that is proven by the count above
    met = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).join(F.broadcast(chosen), "doc_id")
    # an id may stand on many rows and texts may be long: a second rate bounds rows and bytes
    n, size = met.agg(F.count("*"), F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()
    rate = min(1.0, limit / max(1, n), most_bytes / max(1, size))
    kept = met if rate == 1.0 else met.where(share("doc_id", "text") < rate)
    return kept.dropDuplicates(["doc_id", "text"]).select("text", "toxic")


def related(a: str, b: str) -> bool:
    """Whether one term begins like the other."""
    a, b = a.rstrip("*"), b.rstrip("*")
    return a.startswith(b) or b.startswith(a)


def prune(terms: list[str], fired: list[tuple[frozenset, int]]) -> list[str]:
    """``terms`` in order of evidence without those that toxic texts no longer support once
    texts with a related earlier term are set aside."""
    where: dict[int, set[int]] = {}
    for d, (f, _) in enumerate(fired):
        for i in f:
            where.setdefault(i, set()).add(d)
    kept: list[int] = []
    heads: dict[str, list[int]] = {}
    for i, term in enumerate(terms):
        near = [j for j in heads.get(term[:3], []) if related(term, terms[j])]
        rest = where.get(i, set()).difference(*(where.get(j, set()) for j in near)) if near else where.get(i, set())
        toxic = sum(fired[d][1] for d in rest)
        if toxic >= 2 and toxic >= 0.7 * len(rest):
            kept.append(i)
            heads.setdefault(term[:3], []).append(i)
    return [terms[i] for i in kept]


def _size(terms: list[str]) -> int:
    return len(terms) + 1 + len(PATTERNS) + len(HITS) + 1


def fit(docs: DataFrame, labels: DataFrame, limit: int = SAMPLE_DOCS) -> ToxicityModel:
    with common.Scratch(docs.sparkSession, "toxicity") as scratch:
        rows = scratch.write(training_rows(docs, labels, limit), "sample")
        n = {r["toxic"]: r["n"] for r in rows.groupBy("toxic").agg(F.count("*").alias("n")).collect()}
        counts = scratch.write(rows.mapInArrow(_term_counts, "term string, toxic long, clean long").groupBy("term").agg(F.sum("toxic").alias("toxic"), F.sum("clean").alias("clean")), "terms")

        def votes_under(terms: list[str]) -> list[tuple[frozenset, int]]:
            model = ToxicityModel(terms, np.zeros(_size(terms)), 0.0)

            def fired(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
                for whole in batches:
                    for batch in common.byte_slices(whole, "text", SLICE_BYTES):
                        yield pa.RecordBatch.from_arrays([pa.array([sorted(f) for f in model.features(common.column(batch, "text").to_pylist())], pa.list_(pa.int32())), common.column(batch, "toxic")], names=["fired", "toxic"])

            found = rows.mapInArrow(fired, "fired array<int>, toxic int").collect()  # bounded by the sample
            return [(frozenset(r["fired"]), r["toxic"]) for r in found]

        terms = select_terms(counts, n.get(1, 0), n.get(0, 0))
        terms = prune(terms, votes_under(terms))
        votes_of = Counter(votes_under(terms))
    m = _size(terms)
    model = ToxicityModel(terms, np.zeros(m), 0.0)
    if not n.get(1) or not n.get(0):  # nothing to learn from: the fixed list decides
        model.weights[len(terms)], model.bias = 6.0, -4.0
        return model
    patterns = sorted(votes_of, key=lambda v: (sorted(v[0]), v[1]))
    votes = Votes([f for f, _ in patterns], [votes_of[v] for v in patterns], m)
    polarity = np.where(np.arange(m) == m - 1, -1, 1)
    model.label_model = LabelModel.fit(votes, polarity, np.array([v[1] for v in patterns]))
    model.weights, model.bias = fit_linear(votes, model.label_model.posterior(votes))
    return model


def score(docs: DataFrame, model: ToxicityModel, threshold: float = THRESHOLD) -> DataFrame:
    """All columns of ``docs`` and score, predicted, which replace columns of these names."""
    return _scored(docs, model, threshold, ["score", "predicted"])


def _scored(docs: DataFrame, model: ToxicityModel, threshold: float, names: list[str]) -> DataFrame:
    held, key = docs.sparkSession.sparkContext.broadcast((model.terms, model.weights, model.bias)), uuid.uuid4().hex  # at most MAX_TERMS
    taken = {n.lower() for n in names}
    kept = [f for f in docs.schema if f.name.lower() not in taken]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = common.resident(key, lambda: ToxicityModel(*held.value))
        for whole in batches:
            for batch in common.byte_slices(whole, "text", SLICE_BYTES):
                p = own.score(common.column(batch, "text").to_pylist())
                yield pa.RecordBatch.from_arrays([*(common.column(batch, f.name) for f in kept), pa.array(p, pa.float64()), pa.array((p >= threshold).astype(np.int32))], names=[*(f.name for f in kept), *names])

    return docs.mapInArrow(run, StructType([*kept, StructField(names[0], DoubleType()), StructField(names[1], IntegerType())]))


def clean(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """Rows of ``docs`` that are not predicted toxic, with the columns and values they came with."""
    names = [common.free_name(docs, n) for n in ("score", "predicted")]
    return _scored(docs, fit(docs, labels), THRESHOLD, names).where(F.col(names[1]) == 0).select(*docs.columns)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    model = fit(docs.select("doc_id", "text"), common.table(spark, sf_dir, "labels"))
    rows = score(docs.select("doc_id", "text"), model)
    return rows.select("doc_id", common.held_out(F.col("doc_id")).alias("held_out"), "score", "predicted")
