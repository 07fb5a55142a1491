"""Language identification: whole words first, then ever shorter character n-grams for words never seen.

A known word scores by its logarithmic relative frequency in each language. A word outside the vocabulary is broken
into the longest character n-grams of which the model knows at least one, and scores by their mean. What a language
lacks costs a fixed penalty. A text's score is the sum over its words.
"""

from __future__ import annotations

import re
from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from prefrank.llm.common import arrow_rows, materialise, slices, table

TRAIN_DOCS = 20_000  # documented bound on the labelled rows a model is fitted on; all their words and n-grams count
MAX_GRAM = 4
PENALTY = 7.0
UNDETERMINED = "und"
WORD = re.compile(r"[^\W\d_]+")


def held_out(doc_id: str = "doc_id") -> Column:
    """Rows that nothing is learned from: a fifth, by the checksum of the id as text; a null id is one of them."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 5 == 0, F.lit(True))


def words_in(text: str) -> list[str]:
    return WORD.findall(text.lower())


def grams_of(word: str, n: int) -> list[str]:
    """Character n-grams of a word with its ends marked; single characters without marks."""
    padded = f" {word} " if n > 1 else word
    return [padded[k : k + n] for k in range(len(padded) - n + 1)]


def training_rows(docs: DataFrame, limit: int = TRAIN_DOCS) -> DataFrame:
    """About `limit` labelled documents outside the held-out fifth, chosen by the hash of their id."""
    usable = docs.where(~held_out() & F.col("lang").isNotNull() & F.col("text").isNotNull()).select("doc_id", "text", "lang")
    share = min(1.0, limit / max(1, usable.select("doc_id").count()))
    return usable.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20)) < int(share * (1 << 20)))


def key_of(n: int, gram: str) -> int:
    """64 bits that stand for a word (n = 0) or an n-gram."""
    return xxhash.xxh3_64_intdigest(gram, n)


def counted(rows: DataFrame) -> DataFrame:
    """(lang, n, key, count): words (n = 0) and the n-grams of every word, by their hashes, summed over the rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, 1 << 20):
                found: defaultdict = defaultdict(Counter)
                for lang, text in zip(part["lang"].to_pylist(), part["text"].to_pylist()):
                    found[lang].update(words_in(text))
                for lang, words in found.items():
                    sums = [Counter() for _ in range(MAX_GRAM + 1)]
                    sums[0] = words
                    for word, c in words.items():
                        for n in range(1, MAX_GRAM + 1):
                            for gram in grams_of(word, n):
                                sums[n][gram] += c
                    for n, own in enumerate(sums):
                        k = len(own)
                        keys = np.fromiter((key_of(n, x) for x in own), np.uint64, k).view(np.int64)
                        yield pa.RecordBatch.from_arrays([pa.array([lang] * k, pa.string()), pa.array([n] * k, pa.int32()), pa.array(keys), pa.array(list(own.values()), pa.int64())], ["lang", "n", "key", "count"])

    made = arrow_rows(rows.select("lang", "text"), run, "lang string, n int, key long, count long")
    return made.groupBy("lang", "n", "key").agg(F.sum("count").alias("count"))


@dataclass
class LanguageModel:
    """Log frequencies of words and n-grams, one column a language. keys[n] is sorted (n = 0: words), and leads to the rows
    of logs[n]. Entries are known by 64-bit hashes, so a model takes a few bytes an entry and no strings."""

    langs: list[str]
    keys: list[np.ndarray]
    logs: list[np.ndarray]

    @classmethod
    def fit(cls, docs: DataFrame, limit: int = TRAIN_DOCS) -> LanguageModel:
        """Learns from docs (doc_id, text, lang). What reaches the driver is bounded by the words of `limit` documents."""
        counts = materialise(counted(training_rows(docs, limit)), "language-counts")
        total = {(r["lang"], r["n"]): r["s"] for r in counts.groupBy("lang", "n").agg(F.sum("count").alias("s")).collect()}
        langs = sorted({lang for lang, _ in total})
        keys, logs = [], []
        for n in range(MAX_GRAM + 1):
            by_lang = [counts.where((F.col("n") == n) & (F.col("lang") == lang)).select("key", "count").toArrow() for lang in langs]
            own = [(t["key"].to_numpy().view(np.uint64), t["count"].to_numpy()) for t in by_lang]
            known = np.unique(np.concatenate([k for k, _ in own])) if own else np.zeros(0, np.uint64)
            log = np.full((len(known), len(langs)), -PENALTY * np.log(10), np.float32)
            for column, (k, c) in enumerate(own):
                log[np.searchsorted(known, k), column] = np.log(c / total.get((langs[column], n), 1))
            keys.append(known)
            logs.append(log)
        return cls(langs, keys, logs)

    def rows(self, n: int, grams: list[str]) -> np.ndarray:
        """Where grams are in logs[n]; -1 for what is not known."""
        wanted = np.fromiter((key_of(n, x) for x in grams), np.uint64, len(grams))
        if not len(self.keys[n]):
            return np.full(len(wanted), -1)
        at = np.minimum(np.searchsorted(self.keys[n], wanted), len(self.keys[n]) - 1)
        return np.where(self.keys[n][at] == wanted, at, -1)

    def back_off(self, word: str) -> np.ndarray:
        """The mean log frequencies of the longest n-grams of an unseen word that are known at all."""
        for n in range(MAX_GRAM, 0, -1):
            at = self.rows(n, grams_of(word, n))
            if (known := at[at >= 0]).size:
                return self.logs[n][known].mean(0, dtype=np.float64)
        return np.zeros(len(self.langs))

    def predict(self, text: str | None) -> tuple[str, float]:
        words = words_in(text) if text else []
        if not self.langs or not any(c.isalpha() for w in words for c in w):
            return UNDETERMINED, 0.0
        counts = Counter(words)
        times = np.fromiter(counts.values(), np.float64, len(counts))
        at = self.rows(0, list(counts))
        total = times[at >= 0] @ self.logs[0][at[at >= 0]]
        for k, (word, c) in enumerate(counts.items()):
            if at[k] < 0:
                total = total + c * self.back_off(word)
        odds = np.exp(total - total.max())
        best = int(odds.argmax())  # ties go to the first in alphabetical order
        return self.langs[best], float(odds[best] / odds.sum())


def identify(docs: DataFrame, model: LanguageModel) -> DataFrame:
    """doc_id, held_out, lang_pred, score for every row of docs (doc_id, text).

    Null texts and texts without a letter, and all texts when no language was learned, are `und` with score 0. The
    score is the posterior of the chosen language under equal priors. Repeated rows get equal results; other columns
    are not read; an empty table gives an empty result.
    """
    sent = docs.sparkSession.sparkContext.broadcast(model)  # the words and n-grams of at most TRAIN_DOCS documents

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = sent.value
        for batch in batches:
            for part in slices(batch):
                found = [own.predict(x) for x in part["text"].to_pylist()]
                yield pa.RecordBatch.from_arrays([part["doc_id"], part["held_out"], pa.array([x for x, _ in found], pa.string()), pa.array([x for _, x in found], pa.float64())], ["doc_id", "held_out", "lang_pred", "score"])

    return arrow_rows(docs.select("doc_id", held_out().alias("held_out"), "text"), run, "doc_id long, held_out boolean, lang_pred string, score double")


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text", "lang")
    return identify(docs.drop("lang"), LanguageModel.fit(docs))
