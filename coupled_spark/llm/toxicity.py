"""Toxicity by gradient-boosted trees over dense features of a text.

The features: densities of a weighted lexicon (plain, disguised, near a
second-person word), shares of capitals, of punctuation and of obfuscated words.
The lexicon is learned from the labelled rows: words that far more toxic than
clean documents hold. Trees are fitted on folds 0 and 3 of the labelled rows, each
fold's features by the lexicon of the other, so that no text is counted by words that
it has itself put forward. The lexicon of both folds serves fold 1, on which scores
are calibrated isotonically, and every text that is scored; fold 2 is never learned from.
Where one fold alone has labels of both kinds, its lexicon serves all. At most
``max_labelled`` labelled rows, those with the smallest identifier hashes, are
used: the bound on what the driver holds, in rows of a few dozen numbers.
Scoring reads every whole text once and needs no shuffle.

Defined cases: null and empty texts are scored by the features of no words.
Null labels are not learned from; of a document's repeated labels the largest
counts. Without labels of both kinds every score is the share of toxic labels
(0 without any). Repeated rows score alike; an empty table gives no rows.
"""

from __future__ import annotations

import re
from collections import Counter
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coupled_spark.llm.boosting import BoostedTrees
from coupled_spark.llm.common import fold, map_arrow, slices, table, texts

_WORD = re.compile(r"[^\x20\x09-\x0D]+")
# Digits and signs that stand for letters in disguised words.
_DISGUISES = str.maketrans({"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "@": "a", "$": "s", "!": "i"})
_SECOND_PERSON = frozenset("you your yours yourself u ur tu te toi ton ta tes vous votre vos du dich dir dein deine ihr euch euer sie usted ustedes ti tus su vosotros".split())
_EDGE = ".,;:!?\"'()[]{}<>|*#$%&~_-/\\"
_UPPER = b"ABCDEFGHIJKLMNOPQRSTUVWXYZ"
_MARKS = b".,;:?\"'()[]{}"

HIT, DISGUISED, PERSON, CAPITAL, OBSCURED = 1, 2, 4, 8, 16


def plain_form(word: str) -> str:
    return word.strip(_EDGE).lower()


def bare_form(word: str) -> str:
    """The letters a disguised word stands for; dots, dashes and stars within it go."""
    return "".join(c for c in word.strip(_EDGE).lower().translate(_DISGUISES) if c.isalpha())


def is_obscured(plain: str) -> bool:
    return not plain.isalpha() and sum(map(str.isalpha, plain)) >= 2


@dataclass
class WordCoder:
    """Flags of a word, and its lexicon weight in hundredths above them; remembers many words."""

    lexicon: dict[str, float]
    remember: int = 400_000
    known: dict[str, int] = field(default_factory=dict)

    def __call__(self, word: str) -> int:
        code = self.known.get(word)
        if code is None:
            plain = plain_form(word)
            code, weight = 0, self.lexicon.get(plain)
            if weight is not None:
                code |= HIT
            if plain and not plain.isalpha() and is_obscured(plain):
                code |= OBSCURED
                if weight is None and (weight := self.lexicon.get(bare_form(word))) is not None:
                    code |= HIT | DISGUISED
            if plain in _SECOND_PERSON:
                code |= PERSON
            if len(plain) > 1 and word.isupper():
                code |= CAPITAL
            code |= int(100 * (weight or 0)) << 8
            if len(self.known) < self.remember:
                self.known[word] = code
        return code


FEATURES = ("log_words", "hits", "hit_density", "weight_density", "distinct_hits", "disguised_hits", "near_person", "person_density", "capital_words", "capitals", "marks", "exclaimed", "obscured", "capital_hits", "hit_gap")


def features(text: str, coder: WordCoder) -> list[float]:
    words = _WORD.findall(text)
    n = len(words)
    code = np.fromiter(map(coder, words), np.int64, n)
    data = text.encode()
    size = max(1, len(data))
    hit = np.flatnonzero(code & HIT)
    person = np.flatnonzero(code & PERSON)
    near = 0
    if len(hit) and len(person):
        at = np.searchsorted(person, hit)
        before = hit - person[np.maximum(at - 1, 0)]
        after = person[np.minimum(at, len(person) - 1)] - hit
        near = int(((np.abs(before) <= 4) | (np.abs(after) <= 4)).sum())
    per = 1000.0 / max(1, n)
    has = lambda flag: int(np.count_nonzero(code & flag))
    return [
        float(np.log1p(n)),
        len(hit),
        len(hit) * per,
        float((code[hit] >> 8).sum()) * per / 100,
        len({words[i].strip(_EDGE).lower() for i in hit}),
        has(DISGUISED),
        near,
        len(person) * per,
        has(CAPITAL) * per,
        (len(data) - len(data.translate(None, _UPPER))) / size,
        (len(data) - len(data.translate(None, _MARKS))) / size,
        data.count(b"!") * per,
        has(OBSCURED) * per,
        int(np.count_nonzero(code[hit] & CAPITAL)),
        float(n / (len(hit) + 1)),
    ]


def feature_rows(df: DataFrame, lexicon: dict[str, float], id_col: str, text_col: str, model: BoostedTrees | None = None) -> DataFrame:
    """``doc_id`` with the features, or with ``score`` where a model is given."""

    def make():
        coder = WordCoder(lexicon)

        def step(batch):
            for part in slices(batch, text_col):
                x = np.array([features(t, coder) for t in texts(part, text_col)], dtype=float).reshape(-1, len(FEATURES))
                ids = part.column(0).cast(pa.int64())
                if model is None:
                    yield pa.RecordBatch.from_arrays([ids, pa.array(list(x), pa.list_(pa.float64()))], names=["doc_id", "x"])
                else:
                    yield pa.RecordBatch.from_arrays([ids, pa.array(model.score(x), pa.float64())], names=["doc_id", "score"])

        return step

    return map_arrow(df.select(id_col, text_col), make, "doc_id long, " + ("x array<double>" if model is None else "score double"))


def learn_lexicon(rows: DataFrame, size: int = 300, least: int = 3) -> dict[str, float]:
    """Words by the log odds of toxic against clean documents that hold them.

    A word must be in at least ``least`` toxic documents and three times likelier
    there; the ``size`` words with the surest odds stay.
    """

    def make():
        def step(batch):
            held: dict[int, Counter] = {0: Counter(), 1: Counter()}
            for text, toxic in zip(texts(batch, "text"), batch.column("toxic").to_pylist(), strict=True):
                words = {plain_form(w) for w in set(_WORD.findall(text))}
                held[toxic].update(words | {bare_form(w) for w in words if is_obscured(w)})
            words = list(held[0] | held[1])
            return pa.RecordBatch.from_arrays([pa.array(words, pa.string()), pa.array([held[1][w] for w in words], pa.int64()), pa.array([held[0][w] for w in words], pa.int64())], names=["word", "toxic", "clean"])

        return step

    n = {r.toxic: r.n for r in rows.groupBy("toxic").agg(F.count("*").alias("n")).collect()}
    counted = map_arrow(rows.select("text", "toxic"), make, "word string, toxic long, clean long").groupBy("word").agg(F.sum("toxic").alias("toxic"), F.sum("clean").alias("clean"))
    odds = F.log((F.col("toxic") + 0.5) / (n[1] + 1)) - F.log((F.col("clean") + 0.5) / (n[0] + 1))
    surest = odds / F.sqrt(1 / (F.col("toxic") + 0.5) + 1 / (F.col("clean") + 0.5))
    chosen = counted.filter((F.col("toxic") >= least) & (F.col("word") != "")).withColumn("odds", odds).filter("odds > 1.1").orderBy(surest.desc(), "word").limit(size)
    return {r.word: r.odds for r in chosen.filter(surest > 3).collect()}


@dataclass
class ToxicityModel:
    lexicon: dict[str, float]
    trees: BoostedTrees


def fit(docs: DataFrame, labels: DataFrame, *, max_labelled: int = 24_000, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic") -> ToxicityModel:
    known = labels.filter(F.col(label_col).isNotNull() & F.col(id_col).isNotNull()).groupBy(F.col(id_col).alias("id")).agg(F.max((F.col(label_col) > 0).cast("int")).alias("toxic")).withColumn("fold", fold("id")).filter("fold <> 2")
    chosen = known.orderBy(F.xxhash64("id"), "id").limit(max_labelled)
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).join(F.broadcast(chosen), "id").select("id", "text", "toxic", "fold").persist()
    counts = {(r.fold, r.toxic) for r in rows.select("fold", "toxic").distinct().collect()}
    both = lambda *folds: {t for f, t in counts if f in folds} == {0, 1}
    trees, lexicon = BoostedTrees(), {}
    if both(0, 3):
        lexicon = learn_lexicon(rows.filter("fold in (0, 3)"))
    if counts:
        crossed = both(0) and both(3)
        of = {1: lexicon} | {f: learn_lexicon(rows.filter(F.col("fold") == 3 - f)) if crossed else lexicon for f in (0, 3)}
        frames = [feature_rows(rows.filter(F.col("fold") == f), words, "id", "text").withColumn("fold", F.lit(f)) for f, words in of.items()]
        joined = reduce(DataFrame.unionByName, frames).join(F.broadcast(chosen.select("id", "toxic")), F.col("doc_id") == F.col("id"))
        got = joined.select("fold", "toxic", "x").orderBy("doc_id").collect()  # max_labelled rows at most
        x, y, f = np.array([r.x for r in got]), np.array([r.toxic for r in got]), np.array([r.fold for r in got])
        if both(0, 3):
            trees.fit(x[f != 1], y[f != 1])
        held = (f == 1) if (f == 1).any() else f >= 0
        trees.calibrate(x[held], y[held])
    rows.unpersist()
    return ToxicityModel(lexicon, trees)


def score(df: DataFrame, model: ToxicityModel, *, id_col: str = "doc_id", text_col: str = "text", threshold: float = 0.3) -> DataFrame:
    scored = feature_rows(df, model.lexicon, id_col, text_col, model.trees)
    return scored.select("doc_id", (fold("doc_id") == 2).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return score(docs, fit(docs, table(spark, sf_dir, "labels")))
