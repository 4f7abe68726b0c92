"""Language identification by words first, backing off to character n-grams.

A word met in training scores each language by its smoothed log frequency there. A word that was not met
scores by its character n-grams: the longest length at which any of its n-grams is known decides.

The model is fitted on a bounded sample, in each language the `max_docs` labelled rows of smallest hash, or fewer once
they hold `max_chars` characters, and keeps every count of it; both bounds are parameters, and prediction covers
every row and whole texts. Text that is null or has no letter gets `und` and score 0, as does all text where
nothing was learned. Ties go to the language that sorts first. Repeated rows get equal results, a row
without label, id or text is never learned from, and extra columns are ignored.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from seriesmend.llm.common import id_and_text, materialise, release, slices, table, trim

words_of = regex.compile(r"\p{L}+").findall
LONGEST = 5
UNKNOWN = "und"


def grams_of(word: str, n: int) -> list[str]:
    """Character n-grams of a word with its ends marked."""
    marked = f"<{word}>"
    return [marked[i : i + n] for i in range(len(marked) - n + 1)]


class Frequencies:
    """Smoothed log frequencies of texts by language, held sparse: a language that lacks a text has the value of count 0."""

    def __init__(self, texts: pa.Array, n: np.ndarray, lang: np.ndarray, count: np.ndarray, languages: int, smoothing: float):
        """One entry for each text and language that has it; n: the kind of each entry, equal for equal texts."""
        coded = texts.dictionary_encode()
        code, order = coded.indices.to_numpy(), np.argsort(coded.indices.to_numpy(), kind="stable")
        self.texts, self.start = coded.dictionary, np.concatenate([[0], np.cumsum(np.bincount(code, minlength=len(coded.dictionary)))])
        self.n = np.zeros(len(self.texts), np.int8)
        self.n[code] = n
        total = np.zeros((LONGEST + 1, languages))
        np.add.at(total, (n, lang), count)
        total += smoothing * np.maximum(np.bincount(self.n, minlength=LONGEST + 1), 1)[:, None]
        self.absent = np.log(smoothing / total)
        self.lang, self.value = lang[order].astype(np.int32), np.log((count + smoothing) / total[n, lang])[order]

    @cached_property
    def at(self) -> dict[str, int]:
        return {x: i for i, x in enumerate(self.texts.to_pylist())}

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k != "at"}

    def __contains__(self, text: str) -> bool:
        return text in self.at

    def get(self, text: str) -> np.ndarray | None:
        if (i := self.at.get(text)) is None:
            return None
        row, entries = self.absent[self.n[i]].copy(), slice(self.start[i], self.start[i + 1])
        row[self.lang[entries]] = self.value[entries]
        return row

    def __getitem__(self, text: str) -> np.ndarray:
        if (row := self.get(text)) is None:
            raise KeyError(text)
        return row


@dataclass
class LanguageModel:
    languages: list[str]
    words: Frequencies
    grams: Frequencies  # lengths 1 .. LONGEST

    def vector(self, word: str) -> np.ndarray:
        if (found := self.words.get(word)) is not None:
            return found
        for n in range(min(LONGEST, len(word) + 2), 0, -1):
            if known := [v for g in grams_of(word, n) if (v := self.grams.get(g)) is not None]:
                return np.mean(known, axis=0)
        return np.zeros(len(self.languages))


def model_from(words: pa.Table, grams: pa.Table, smoothing: float = 0.5) -> LanguageModel:
    """lang, gram, n (0 for a word), count; a row for each text and language that has it."""
    languages = sorted(set(words["lang"].unique().to_pylist()))

    def frequencies(found: pa.Table) -> Frequencies:
        lang = pc.index_in(found["lang"].combine_chunks(), pa.array(languages, pa.string())).to_numpy()
        return Frequencies(found["gram"].combine_chunks(), found["n"].to_numpy(), lang, found["count"].to_numpy(), len(languages), smoothing)

    return LanguageModel(languages, frequencies(words), frequencies(grams))


class Predictor:
    """Keeps each word's vector; a text is then a sum of rows. Emptied when full."""

    def __init__(self, model: LanguageModel, most: int = 300_000, evidence: int = 30):
        self.model, self.most, self.evidence = model, most, evidence
        self.clear()

    def clear(self) -> None:
        self.at: dict[str, int] = {}
        self.rows = np.zeros((0, len(self.model.languages)))

    def __call__(self, texts: list[str]) -> tuple[list[str], np.ndarray]:
        """Language and score of each text: the posterior, with evidence scaled to that of `evidence` words at most."""
        model = self.model
        split = [words_of(x.lower()) for x in texts]
        if len(self.at) > self.most:
            self.clear()
        at = self.at
        if fresh := list(dict.fromkeys(w for words in split for w in words if w not in at)):
            self.rows = np.concatenate([self.rows, np.array([model.vector(w) for w in fresh]).reshape(len(fresh), -1)])
            at.update(zip(fresh, range(len(at), len(at) + len(fresh))))
        names, scores = [], np.zeros(len(texts))
        for i, words in enumerate(split):
            if not words or not model.languages:
                names.append(UNKNOWN)
                continue
            rows = np.fromiter(map(at.__getitem__, words), np.int64, len(words))
            total = self.rows[rows].mean(axis=0) * min(len(words), self.evidence)
            odds = np.exp(total - total.max())
            best = int(np.argmax(odds))
            names.append(model.languages[best])
            scores[i] = odds[best] / odds.sum()
        return names, scores


COUNTS = "lang string, gram string, n int, count long"


def _sums(entries):
    """entries: Counters keyed by (lang, text, n); sums them up, and sends off what gets large."""
    counts: Counter = Counter()

    def drain():
        keys = list(counts)
        yield pa.RecordBatch.from_arrays([pa.array([k[0] for k in keys], pa.string()), pa.array([k[1] for k in keys], pa.string()), pa.array([k[2] for k in keys], pa.int32()), pa.array([counts[k] for k in keys], pa.int64())], ["lang", "gram", "n", "count"])
        counts.clear()

    for found in entries:
        for key, k in found:
            counts[key] += k
        if len(counts) > 100_000:
            yield from drain()
    yield from drain()
    trim()


def _count_words(batches):
    return _sums((((lang, word, 0), k) for word, k in Counter(words_of(text.lower())).items()) for batch in batches for part in slices(batch, "text", 1 << 20) for lang, text in zip(part["lang"].to_pylist(), part["text"].to_pylist()))


def _count_grams(batches):
    return _sums((((lang, g, n), k) for n in range(1, LONGEST + 1) for g in grams_of(word, n)) for batch in batches for lang, word, k in zip(*(batch[c].to_pylist() for c in ("lang", "gram", "count"))))


def sample_of(rows: DataFrame, max_docs: int, max_chars: int, buckets: int = 4096) -> DataFrame:
    """Of each language the max_docs rows of smallest hash, or fewer: none after the one that reaches max_chars.

    rows: doc_id, text, lang, none null. Counts by ranges of the hash tell which ranges can hold such rows, so
    only about as many rows as are taken meet in a language's window."""
    chars = F.length("text").cast("long")
    rows = rows.withColumn("h", F.xxhash64("doc_id")).withColumn("bucket", F.floor((F.col("h") / F.lit(2.0**64) + 0.5) * buckets).cast("int"))
    by_range = rows.groupBy("lang", "bucket").agg(F.count("*").alias("docs"), F.sum(chars).alias("chars"))
    before = Window.partitionBy("lang").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    met = [F.coalesce(F.sum(c).over(before), F.lit(0)).alias(f"{c}_before") for c in ("docs", "chars")]
    open_ = by_range.select("lang", "bucket", *met).where((F.col("docs_before") < max_docs) & (F.col("chars_before") < max_chars))
    last = open_.groupBy("lang").agg(F.max("bucket").alias("last"))  # a row for each language
    near = rows.join(F.broadcast(last), "lang").where("bucket <= last")
    in_order = Window.partitionBy("lang").orderBy("h", "doc_id", "text")
    ranked = near.withColumn("rank", F.row_number().over(in_order)).withColumn("chars_before", F.coalesce(F.sum(chars).over(in_order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    return ranked.where((F.col("rank") <= max_docs) & (F.col("chars_before") < max_chars)).select("lang", "text")


def fit(labelled: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", max_docs: int = 4000, max_chars: int = 64_000_000) -> LanguageModel:
    """The driver gets the distinct words and n-grams of the sample, which the two bounds hold down in each language."""
    rows = labelled.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"), F.col(lang_col).cast("string").alias("lang"))
    sample = sample_of(rows.where("doc_id is not null and text is not null and lang is not null"), max_docs, max_chars)
    summed = F.sum("count").alias("count")
    words = materialise(sample.mapInArrow(_count_words, COUNTS).groupBy("lang", "gram", "n").agg(summed))
    grams = words.mapInArrow(_count_grams, COUNTS).groupBy("lang", "gram", "n").agg(summed)  # from distinct words, not from texts
    return model_from(words.toArrow(), grams.toArrow())


def predict(docs: DataFrame, model: LanguageModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, lang_pred, score for each row."""
    shared = docs.sparkSession.sparkContext.broadcast(model)  # bounded by fit's sample

    def run(batches):
        name = Predictor(shared.value)
        for batch in batches:
            for part in slices(batch, "text", 1 << 20):
                names, scores = name(part["text"].fill_null("").to_pylist())
                yield pa.RecordBatch.from_arrays([part["doc_id"], pa.array(names, pa.string()), pa.array(scores)], ["doc_id", "lang_pred", "score"])
        del name
        release(shared)
        trim()

    return id_and_text(docs, id_col, text_col).mapInArrow(run, "doc_id long, lang_pred string, score double")


def agreeing(docs: DataFrame, model: LanguageModel, text_col: str = "text", lang_col: str = "lang", least_score: float = 0.999, least_words: int = 30) -> DataFrame:
    """The rows of docs, all columns as they are, but for those without a letter and those whose label is another
    learned language than the one found with least_score or more in least_words words or more."""
    shared = docs.sparkSession.sparkContext.broadcast(model)  # bounded by fit's sample

    def stays(text: str, label: str | None, found: str, score: float) -> bool:
        if found == UNKNOWN:  # no letter, or nothing was learned
            return bool(words_of(text.lower()))
        return label == found or label not in model_languages or score < least_score or len(words_of(text.lower())) < least_words

    model_languages = frozenset(model.languages)

    def run(batches):
        name = Predictor(shared.value)
        for batch in batches:
            for part in slices(batch, text_col, 1 << 20):
                texts = part[text_col].fill_null("").to_pylist()
                names, scores = name(texts)
                yield part.filter(pa.array(map(stays, texts, part[lang_col].to_pylist(), names, scores), pa.bool_()))
        del name
        release(shared)
        trim()

    return docs.mapInArrow(run, docs.schema)


def held_out(id_col: str = "doc_id"):
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 5 == 0, F.lit(False))


def op3_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = fit(docs.where(~held_out()))
    return predict(docs, model).select("doc_id", held_out().alias("held_out"), "lang_pred", "score")
