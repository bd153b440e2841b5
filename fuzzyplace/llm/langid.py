"""Language identification with words first and character n-grams for unseen words.

Fitting counts words by language over a bounded, balanced sample of labelled documents, whole
texts each; n-gram counts follow from the word counts. A known word scores its log frequency per
language. An unseen word falls back to its n-grams, longest first: the first length of which some
gram is known decides, by the mean log frequency of the known grams. A document's score per
language is the sum over its words, centred per word; the posterior of the best is the score.

Cases: a null text, or one without letters, is ``und`` with score 0, and so is every text if
nothing could be learned; letters are those of Unicode's letter categories, so digits of any form are
none; ties go to the alphabetically first language; only the text is read; ids of any type are carried on.
"""

from __future__ import annotations

from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from fuzzyplace.llm.common import bounded_batches, freed, map_batches, type_of

UNKNOWN = "und"
#: The bound of the labelled sample: about so many documents for each language.
DOCS_PER_LANG = 600
LONGEST_GRAM = 5
#: Fewest occurrences of a known word and of a known gram, and the added count of smoothing.
MIN_WORD, MIN_GRAM, ADDED = 2, 3, 0.5
#: Words that a worker remembers the scores of before it starts afresh.
MEMO = 150_000

_WORD = regex.compile(r"\p{L}+")


@dataclass
class Model:
    """Log frequencies, centred over the languages: one row of ``table`` per word or gram."""

    langs: list[str]
    words: dict[str, int]
    grams: dict[str, int]
    table: np.ndarray


def grams_of(word: str, n: int) -> list[str]:
    """Character n-grams of a word between boundary marks."""
    marked = f"^{word}$"
    return [marked[i : i + n] for i in range(len(marked) - n + 1)] if n > 1 else list(word)


def _rows(counts: dict[str, np.ndarray], fewest: int) -> tuple[list[str], np.ndarray]:
    keys = sorted(k for k, v in counts.items() if v.sum() >= fewest)
    if not keys:
        return [], np.zeros((0, len(next(iter(counts.values()), []))), np.float32)
    seen = np.array([counts[k] for k in keys])
    totals = sum(counts.values())
    logs = np.log((seen + ADDED) / (totals + ADDED * len(counts)))
    return keys, (logs - logs.mean(axis=1, keepdims=True)).astype(np.float32)


def build(counts: list[tuple[str, str, int]]) -> Model:
    """A model from (language, word, occurrences)."""
    langs = sorted({lang for lang, _, _ in counts})
    at = {lang: i for i, lang in enumerate(langs)}
    words: dict[str, np.ndarray] = defaultdict(lambda: np.zeros(len(langs)))
    for lang, word, n in counts:
        words[word][at[lang]] += n
    keys, table = _rows(words, MIN_WORD)
    model = Model(langs, {k: i for i, k in enumerate(keys)}, {}, table)
    for n in range(1, LONGEST_GRAM + 1):
        per_lang = [Counter() for _ in langs]
        for word, seen in words.items():
            for gram in grams_of(word, n):
                for i, c in enumerate(seen.tolist()):
                    if c:
                        per_lang[i][gram] += c
        held: dict[str, np.ndarray] = {}
        for i, counter in enumerate(per_lang):
            for gram, c in counter.items():
                held.setdefault(gram, np.zeros(len(langs)))[i] = c
        keys, rows = _rows(held, MIN_GRAM)
        model.grams.update((f"{n}:{k}", len(model.table) + i) for i, k in enumerate(keys))
        model.table = np.concatenate([model.table, rows]) if len(keys) else model.table
    return model


class Scorer(dict):
    """Scores of white-space separated tokens, made on first sight and remembered."""

    def __init__(self, model: Model) -> None:
        self.model, self.zero = model, np.zeros(len(model.langs), np.float32)
        self.rows, self.size = np.zeros((1024, len(model.langs)), np.float32), 0
        self.lettered: list[bool] = []

    def word(self, word: str) -> np.ndarray:
        m = self.model
        if (row := m.words.get(word)) is not None:
            return m.table[row]
        for n in range(LONGEST_GRAM, 0, -1):
            known = [r for g in grams_of(word, n) if (r := m.grams.get(f"{n}:{g}")) is not None]
            if known:
                return m.table[known].mean(axis=0)
        return self.zero

    def __missing__(self, token: str) -> int:
        if self.size == len(self.rows):
            self.rows = np.concatenate([self.rows, np.zeros_like(self.rows)])
        found = _WORD.findall(token)
        row, self.size = self.size, self.size + 1
        self.rows[row] = sum((self.word(w) for w in found), self.zero)
        self.lettered.append(bool(found))
        self[token] = row
        return row

    def predict(self, text: str | None) -> tuple[str, float]:
        if self.size > MEMO:
            self.clear()
            self.size, self.lettered = 0, []
        rows = list(map(self.__getitem__, (text or "").lower().split()))
        if not self.model.langs or not any(map(self.lettered.__getitem__, rows)):
            return UNKNOWN, 0.0
        total = self.rows[rows].sum(axis=0, dtype=np.float64)
        best = int(total.argmax())
        return self.model.langs[best], float(1 / np.exp(total - total[best]).sum())


def held_out(doc_id: Column) -> Column:
    """Whether a document is kept from fitting: the CRC-32 of its id as text is divisible by 5."""
    return F.coalesce(F.crc32(doc_id.cast("string")) % 5 == 0, F.lit(False))


def fit(docs: DataFrame, docs_per_lang: int = DOCS_PER_LANG, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> Model:
    """Learn from the labelled documents that are not held out, about ``docs_per_lang`` of each language."""
    known = docs.where(~held_out(F.col(id_col)) & F.col(lang_col).isNotNull() & F.col(text_col).isNotNull())
    sizes = {r["lang"]: r["count"] for r in known.select(F.col(lang_col).alias("lang")).groupBy("lang").count().collect()}
    if not sizes:
        return Model([], {}, {}, np.zeros((0, 0), np.float32))
    share = F.create_map(*[x for lang, n in sizes.items() for x in (F.lit(lang), F.lit(min(1.0, docs_per_lang / n)))])
    drawn = F.pmod(F.xxhash64(F.col(id_col).cast("string")), F.lit(1_000_003)) < share[F.col(lang_col)] * 1_000_003

    def count(cols):
        seen: dict[str, Counter] = defaultdict(Counter)
        for lang, text in zip(cols["lang"], cols["text"], strict=True):
            seen[lang].update(_WORD.findall(text.lower()))
        flat = [(lang, word, n) for lang, words in seen.items() for word, n in words.items()]
        return {"lang": [x[0] for x in flat], "word": [x[1] for x in flat], "n": [x[2] for x in flat]}

    sample = known.where(drawn).select(F.col(lang_col).alias("lang"), F.col(text_col).alias("text"))
    # What comes to the driver is bounded by the sample, not by the table.
    counts = map_batches(sample, count, "lang string, word string, n long").groupBy("lang", "word").agg(F.sum("n").alias("n")).toArrow()
    return build(list(zip(*(counts[c].to_pylist() for c in ("lang", "word", "n")), strict=True)))


_SCORERS: list[Scorer] = []


def _scorer(model: Model) -> Scorer:
    """This worker's scorer of a model, kept from batch to batch."""
    if not _SCORERS or _SCORERS[0].model is not model:
        _SCORERS[:] = [Scorer(model)]
    return _SCORERS[0]


def predict(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, lang_pred, score) of every whole text."""
    shipped = docs.sparkSession.sparkContext.broadcast(model)

    def run(cols):
        scorer = _scorer(shipped.value)
        found = [scorer.predict(t) for t in cols["text"]]
        return {"id": cols["id"], "lang_pred": [f[0] for f in found], "score": [f[1] for f in found]}

    out = map_batches(docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")), run, f"id {type_of(docs, id_col)}, lang_pred string, score double")
    return out.withColumnRenamed("id", id_col)


def identify(docs: DataFrame) -> DataFrame:
    """Fit on the documents that are not held out and predict for all: doc_id, held_out, lang_pred, score."""
    found = predict(docs, fit(docs))
    return found.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")


def keep_identified(docs: DataFrame, min_score: float = 0.5) -> DataFrame:
    """The documents whose language is found with enough certainty; their columns are unchanged."""
    model = fit(docs)
    shipped = docs.sparkSession.sparkContext.broadcast(model)
    bounded_batches(docs.sparkSession)

    @F.arrow_udf("boolean")
    def sure(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        scorer = _scorer(shipped.value)
        for texts in batches:
            found = (scorer.predict(t.as_py()) for t in texts)
            yield pa.array([lang != UNKNOWN and score >= min_score for lang, score in found], pa.bool_())
        freed()

    return docs.where(sure(F.col("text")))
