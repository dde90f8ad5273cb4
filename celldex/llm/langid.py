"""Language identification: multinomial naive Bayes over hashed character n-grams."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from celldex.llm.common import doc_chunks, prepare

#: n-gram lengths, bits of a hashed n-gram, documents that the fit may read (expected number),
#: added count of each n-gram, most languages a model may have.
ORDERS, HASH_BITS, MAX_TRAIN, SMOOTH, MAX_LANGS = (1, 2, 3, 4), 16, 20_000, 0.5, 500
UNKNOWN = "und"

_MUL = np.uint64(0x9E3779B97F4A7C15)


def text_grams(texts: list[str], orders: tuple[int, ...] = ORDERS, bits: int = HASH_BITS) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each order: hashed n-grams of all texts in one array, and where each text's begin.

    Texts are lowered and framed by a space; an n-gram never spans two texts. The arrays of begins
    have one element more than there are texts.
    """
    framed = [f" {t.lower()} " for t in texts]
    flat = np.frombuffer("".join(framed).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
    sizes = np.array([len(t) for t in framed], np.int64)
    ends = np.cumsum(sizes)
    rolling = flat + np.uint64(1)
    for n in range(1, max(orders) + 1):
        if n > 1:
            rolling = rolling[:-1] * _MUL + flat[n - 1 :] + np.uint64(n)
        if n not in orders:
            continue
        count = np.maximum(sizes - (n - 1), 0)
        begins = np.concatenate([[0], np.cumsum(count)])
        keep = np.ones(len(rolling), bool)
        for back in range(n - 1):  # those that begin in the last n - 1 places of a text
            at = ends - 1 - back
            keep[at[(at >= 0) & (at < len(keep))]] = False
        mixed = rolling[keep]
        mixed = (mixed ^ (mixed >> np.uint64(29))) * _MUL
        yield (mixed >> np.uint64(64 - bits)).astype(np.int64), begins


@dataclass(frozen=True)
class LanguageModel:
    """langs[i] has prior log-probability prior[i] and n-gram log-probabilities logp[:, i]."""

    langs: tuple[str, ...]
    prior: np.ndarray
    logp: np.ndarray
    orders: tuple[int, ...] = ORDERS
    bits: int = HASH_BITS

    def score(self, texts: list[str]) -> tuple[list[str], list[float]]:
        """Best language and its posterior probability, for each text; no letter: unknown, 0."""
        if not texts:
            return [], []
        if not self.langs:
            return [UNKNOWN] * len(texts), [0.0] * len(texts)
        total = np.tile(self.prior, (len(texts), 1))
        for grams, begins in text_grams(texts, self.orders, self.bits):
            some = np.flatnonzero(np.diff(begins))
            if len(some):
                for i in range(len(self.langs)):
                    total[some, i] += np.add.reduceat(self.logp[i][grams], begins[some])
        best = total.argmax(axis=1)
        share = 1 / np.exp(np.minimum(total - total.max(axis=1, keepdims=True), 0)).sum(axis=1)
        letter = [any(map(str.isalpha, t)) for t in texts]
        return (
            [self.langs[b] if ok else UNKNOWN for b, ok in zip(best.tolist(), letter, strict=True)],
            [float(s) if ok else 0.0 for s, ok in zip(share.tolist(), letter, strict=True)],
        )


def fit(labelled: DataFrame, max_train: int = MAX_TRAIN, orders: tuple[int, ...] = ORDERS, bits: int = HASH_BITS) -> LanguageModel:
    """A model of the rows (doc_id, text, lang) with a language and a text.

    If there are more than max_train of them, the fit reads about that many, chosen by a hash of
    doc_id, whole. Counts come to the driver: 2^bits numbers for each language.
    """
    spark = prepare(labelled.sparkSession)
    src = labelled.select("doc_id", "text", "lang").where("lang IS NOT NULL AND text IS NOT NULL")
    n = labelled.select("doc_id", "lang").where("lang IS NOT NULL").count()
    if n > max_train:
        src = src.where(F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) < int(1_000_000 * max_train / n) + 1)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, np.ndarray] = {}
        docs: dict[str, int] = {}
        for (_, langs), texts in doc_chunks(batches):
            owner = np.array(langs, object)
            for lang in set(langs):
                at = np.flatnonzero(owner == lang)
                mine = held.setdefault(lang, np.zeros(1 << bits, np.int64))
                docs[lang] = docs.get(lang, 0) + len(at)
                for grams, _ in text_grams([texts[i] for i in at], orders, bits):
                    mine += np.bincount(grams, minlength=1 << bits)
                if len(held) > MAX_LANGS:
                    raise ValueError(f"more than {MAX_LANGS} languages")
        for lang, counts in held.items():
            used = np.flatnonzero(counts)
            yield pa.RecordBatch.from_arrays([pa.array([lang]), pa.array([docs[lang]], pa.int64()), pa.array([used.astype("<i4").tobytes()]), pa.array([counts[used].astype("<i8").tobytes()])], names=["lang", "docs", "at", "counts"])

    sums: dict[str, np.ndarray] = {}
    docs: dict[str, int] = {}
    for r in src.mapInArrow(count, "lang string, docs long, at binary, counts binary").toLocalIterator():
        mine = sums.setdefault(r["lang"], np.zeros(1 << bits, np.int64))
        mine[np.frombuffer(r["at"], "<i4")] += np.frombuffer(r["counts"], "<i8")
        docs[r["lang"]] = docs.get(r["lang"], 0) + r["docs"]
    langs = tuple(sorted(sums))
    if not langs:
        return LanguageModel((), np.zeros(0), np.zeros((0, 1 << bits)), orders, bits)
    prior = np.log(np.array([docs[x] for x in langs], float) / sum(docs.values()))
    table = np.stack([sums[x] for x in langs]) + SMOOTH
    return LanguageModel(langs, prior, np.log(table / table.sum(axis=1, keepdims=True)), orders, bits)


def predict(docs: DataFrame, model: LanguageModel) -> DataFrame:
    """doc_id, lang_pred, score for each row; one pass, no shuffle.

    Null texts and texts without a letter: ``und`` with score 0, as all texts if the model knows no
    language. Other columns are not read; repeated rows give repeated rows.
    """
    spark = prepare(docs.sparkSession)
    shared = spark.sparkContext.broadcast(model)  # 2^bits numbers for each of at most MAX_LANGS languages

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for (keys,), texts in doc_chunks(batches):
            langs, scores = shared.value.score(texts)
            yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array(langs, pa.string()), pa.array(scores, pa.float64())], names=["doc_id", "lang_pred", "score"])

    src = docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].alias("text"))
    return src.mapInArrow(run, "doc_id long, lang_pred string, score double")


def keep_identified(docs: DataFrame, model: LanguageModel) -> DataFrame:
    """The rows of docs whose text has a language (not ``und``), with all their columns."""
    spark = prepare(docs.sparkSession)
    shared = spark.sparkContext.broadcast(model)
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            kept = []
            for _, texts in doc_chunks([pa.RecordBatch.from_arrays([batch.column(at)], names=["text"])], text=0):
                kept += [x != UNKNOWN for x in shared.value.score(texts)[0]]
            yield batch.filter(pa.array(kept, pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def held_out(doc_id) -> F.col:
    """Is crc32 of the number as text 2 modulo 4?"""
    return F.coalesce(F.crc32(F.encode(doc_id.cast("string"), "UTF-8")) % 4 == 2, F.lit(False))
