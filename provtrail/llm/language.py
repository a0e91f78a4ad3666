"""Language identification: known words first, then ever shorter character n-grams.

A word the model knows counts with its log frequency in each language. An unseen
word is covered from the left by the longest known character n-grams, down to
single characters, which count the same way; a character no language has shown
counts nothing.

The model is fitted on about ``max_docs`` labelled documents at most and keeps
``max_words`` words and n-grams for each language and kind, so its size is
bounded whatever the input.
"""

from __future__ import annotations

import re
from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .bpe import slices
from .common import text_of, tidied

UNKNOWN = "und"
WORDS = re.compile(r"[^\W\d_]+")
LONGEST = 4
#: Words whose scores a worker keeps, and numbers in these scores.
CACHE_WORDS, CACHE_CELLS = 60_000, 4_000_000


def words_of(text: str | None) -> list[str]:
    return WORDS.findall((text or "").lower())


@dataclass
class LanguageModel:
    """Log frequencies of words and n-grams by language.

    A key has a row; ``at[row]`` to ``at[row + 1]`` are its entries, languages in
    ``lang`` and log frequencies in ``log``. Languages that never showed it have
    the value of ``base`` for the key's kind, so memory follows what was counted
    and not keys times languages.
    """

    langs: list[str]
    words: dict[str, int]
    grams: dict[str, int]
    at: np.ndarray
    lang: np.ndarray
    log: np.ndarray
    base: np.ndarray
    cache: dict[str, int] = field(default_factory=dict)
    table: np.ndarray | None = None
    #: all logs as a table, where that is small
    dense: np.ndarray | None = None

    def __post_init__(self) -> None:
        n = len(self.at) - 1
        if n * len(self.langs) <= CACHE_CELLS:
            self.dense = np.repeat(self.base, [len(self.words), n - len(self.words)], axis=0)
            self.dense[np.repeat(np.arange(n), np.diff(self.at)), self.lang] = self.log

    @classmethod
    def from_counts(cls, rows: list[tuple[str, str, str, int]]) -> LanguageModel:
        """rows: (lang, kind word or gram, key, count), each lang, kind and key once."""
        langs = sorted({r[0] for r in rows})
        code = {x: k for k, x in enumerate(langs)}
        keys, sizes, lang, log, base = [], [], [], [], np.zeros((2, len(langs)))
        for kind, name in enumerate(("word", "gram")):
            own = sorted((key, code[x], n) for x, what, key, n in rows if what == name)
            number: dict[str, int] = {}
            row = np.array([number.setdefault(key, len(number)) for key, _, _ in own], np.int64)
            which, counts = np.array([x for _, x, _ in own], np.int64), np.array([n for *_, n in own], float)
            total = np.bincount(which, counts, len(langs)) + 0.5 * (len(number) + 1)
            base[kind] = np.log(0.5 / total)
            log.append(np.log((counts + 0.5) / total[which]))
            lang.append(which)
            sizes.append(np.bincount(row, minlength=len(number)))
            keys.append(number)
        first = len(keys[0])
        grams = {x: first + k for x, k in keys[1].items()}
        at = np.r_[0, np.cumsum(np.concatenate(sizes))].astype(np.int64)
        return cls(langs, keys[0], grams, at, np.concatenate(lang).astype(np.int32), np.concatenate(log), base)

    def parts(self) -> tuple:
        """What a worker needs to make the model."""
        return self.langs, self.words, self.grams, self.at, self.lang, self.log, self.base

    def add(self, total: np.ndarray, row: int, kind: int) -> None:
        """Add the logs of a key to those of a text."""
        if self.dense is not None:
            total += self.dense[row]
            return
        i, j = self.at[row], self.at[row + 1]
        total += self.base[kind]
        which = self.lang[i:j]
        total[which] += self.log[i:j] - self.base[kind][which]

    def unseen(self, word: str) -> np.ndarray:
        total, i, padded = np.zeros(len(self.langs)), 0, f" {word} "
        while i < len(padded):
            for n in range(min(LONGEST, len(padded) - i), 0, -1):
                found = self.grams.get(padded[i : i + n])
                if found is not None:
                    self.add(total, found, 1)
                    i += n
                    break
            else:
                i += 1
        return total

    def score(self, word: str) -> np.ndarray:
        found = self.words.get(word)
        if found is None:
            return self.unseen(word)
        if self.dense is not None:
            return self.dense[found]
        total = np.zeros(len(self.langs))
        self.add(total, found, 0)
        return total

    def predict(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        langs, scores = [], []
        for text in texts:
            words = words_of(text)
            if not self.langs or not any(any(map(str.isalpha, w)) for w in words):
                langs.append(UNKNOWN)
                scores.append(0.0)
                continue
            total = np.zeros(len(self.langs))
            rows = []
            for w in words:
                k = self.cache.get(w)
                if k is None:
                    vector = self.score(w)
                    if len(self.cache) >= min(CACHE_WORDS, CACHE_CELLS // len(self.langs)):
                        total += vector
                        continue
                    k = self.cache[w] = len(self.cache)
                    self.room(k)[k] = vector
                rows.append(k)
            total += self.table[rows].sum(0) if rows else 0
            p = np.exp(total - total.max())
            best = int(total.argmax())
            langs.append(self.langs[best])
            scores.append(float(p[best] / p.sum()))
        return langs, scores

    def room(self, k: int) -> np.ndarray:
        """The scores of cached words, with a row k."""
        if self.table is None or k >= len(self.table):
            wider = np.zeros((max(1024, 2 * k), len(self.langs)))
            if self.table is not None:
                wider[: len(self.table)] = self.table
            self.table = wider
        return self.table


def held_out(doc_id: Column, modulus: int = 4, remainder: int = 2) -> Column:
    """Whether crc32 of the doc_id as text has the remainder; a null doc_id counts as an empty text."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % modulus == remainder


def fit(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", max_docs: int = 20_000, max_words: int = 10_000) -> LanguageModel:
    """A model from rows with text and language, at most about max_docs of them, chosen by a hash of the id.

    Repeated rows count each; rows without text or language teach nothing. A table
    without any gives a model without languages.
    """
    docs = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"), F.col(lang_col).cast("string").alias("lang"))
    docs = docs.where(F.col("text").isNotNull() & F.col("lang").isNotNull())
    n = docs.count()
    if n > max_docs:
        docs = docs.where(F.pmod(F.xxhash64("doc_id"), F.lit(n)) < max_docs)

    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, "text", 4_000_000):
                words: dict[str, Counter] = defaultdict(Counter)
                for text, lang in zip(batch.column("text").to_pylist(), batch.column("lang").to_pylist(), strict=True):
                    words[lang].update(words_of(text))
                rows = []
                for lang, seen in words.items():
                    grams: Counter = Counter()
                    for w, k in seen.items():
                        padded = f" {w} "
                        for m in range(1, LONGEST + 1):
                            for i in range(len(padded) - m + 1):
                                grams[padded[i : i + m]] += k
                    rows += [(lang, "word", w, k) for w, k in seen.items()] + [(lang, "gram", g, k) for g, k in grams.items()]
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*rows, strict=True)], ["lang", "kind", "key", "n"])

    counts = docs.mapInArrow(run, "lang string, kind string, key string, n long").groupBy("lang", "kind", "key").agg(F.sum("n").alias("n"))
    rank = F.row_number().over(Window.partitionBy("lang", "kind").orderBy(F.desc("n"), "key"))
    top = counts.where((F.col("n") > 1) | (F.col("kind") == "gram")).withColumn("rank", rank).where(F.col("rank") <= max_words)
    return LanguageModel.from_counts([tuple(r) for r in top.select("lang", "kind", "key", "n").collect()])


def identify(docs: DataFrame, model: LanguageModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, lang_pred, score (posterior probability) for each row of docs.

    A text that is null or has no letter is ``und`` with score 0, and so is all
    if the model has seen no language. Only the text is read for a prediction.
    Rows are judged one by one; an empty table gives an empty result.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model.parts())

    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = LanguageModel(*shared.value)
        for whole in batches:
            for batch in slices(whole, "text", 4_000_000):
                langs, scores = own.predict(batch.column("text").to_pylist())
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(langs, pa.string()), pa.array(scores, pa.float64())], ["doc_id", "lang_pred", "score"])

    docs = text_of(docs, id_col, text_col)
    return docs.mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, lang_pred string, score double")


def language_of(docs: DataFrame, model: LanguageModel, text_col: str = "text") -> Column:
    """The predicted language as a column of docs."""
    return prediction_of(docs, model, text_col)["lang"]


def prediction_of(docs: DataFrame, model: LanguageModel, text_col: str = "text") -> Column:
    """The predicted language and its posterior probability as a column (lang, score) of docs."""
    shared = docs.sparkSession.sparkContext.broadcast(model.parts())

    @F.arrow_udf("struct<lang:string,score:double>")
    def predict(parts: Iterator[pa.Array]) -> Iterator[pa.Array]:
        own = LanguageModel(*shared.value)
        for texts in parts:
            langs: list[str] = []
            scores: list[float] = []
            for i in range(0, len(texts), 500):
                for out, found in zip((langs, scores), own.predict(texts.slice(i, 500).to_pylist()), strict=True):
                    out += found
            yield pa.StructArray.from_arrays([pa.array(langs, pa.string()), pa.array(scores, pa.float64())], ["lang", "score"])

    # else a filter and a projection on the result would each predict
    return predict.asNondeterministic()(F.col(text_col).cast("string"))
