"""Substring deduplication over sliding sentence spans.

Sentences end at ``.``, ``!`` or ``?`` before white space, and at newlines. A sentence of more than
``LONG`` words is cut into pieces at places that the words around them choose, so that a passage gives
the same pieces wherever in a sentence it stands; a piece counts as a sentence. Every single one with at
least ``ONE_WORDS`` words, every run of two with at least ``PAIR_WORDS`` and every run of three with
at least ``MIN_WORDS`` is hashed in lower case with single spaces. Runs that occur more than once in
the corpus keep their first occurrence (in order of doc_id and place); the sentences of all later
ones are removed. Of a passage whose copies begin or end inside a sentence, the part up to the next
end of a sentence or piece stays.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from celldex.llm.common import doc_chunks, free_names, prepare, stored

RUN, MIN_WORDS, PAIR_WORDS, ONE_WORDS = 3, 12, 24, 12
#: Words of the longest sentence that stays whole, and least words between two cuts of a longer one.
LONG, REACH = 24, 6
#: Words whose numbers a worker remembers.
MAX_NUMBERS = 200_000

_BREAK = re.compile(r"(?<=[.!?])\s+|\s*\n\s*")

_WORD = re.compile(r"\S+")
_NUMBERS: dict[str, int] = {}
_MIX = np.uint64(0x9E3779B97F4A7C15)


def _word_number(word: str) -> int:
    got = _NUMBERS.get(word)
    if got is None:
        if len(_NUMBERS) > MAX_NUMBERS:
            _NUMBERS.clear()
        got = _NUMBERS[word] = zlib.crc32(word.encode("utf-8", "replace"))
    return got


def _pieces(lo: int, hi: int, said: str) -> Iterator[tuple[int, int, str]]:
    """A long sentence cut before every word with a lesser number than the REACH words on either side."""
    words = said.lower().split()
    if len(words) <= LONG:
        yield lo, hi, " ".join(words)
        return
    x = [_word_number(w) for w in words]
    at = [i for i in range(1, len(x)) if x[i] < min(x[max(0, i - REACH) : i]) and x[i] <= min(x[i : i + REACH + 1])]
    starts = [m.start() for m in _WORD.finditer(said)]
    for a, b in zip([0, *at], [*at, len(words)], strict=True):
        yield lo + starts[a], hi if b == len(words) else lo + starts[b], " ".join(words[a:b])


def sentences(text: str) -> list[tuple[int, int, str]]:
    """(start, end, normal form) of the sentences, or pieces of long ones; each ends where the next begins."""
    out, lo = [], 0
    for m in _BREAK.finditer(text):
        if m.start() > lo:
            out.append((lo, m.end(), text[lo : m.start()]))
        elif out:
            out[-1] = (out[-1][0], m.end(), out[-1][2])
        lo = m.end()
    if lo < len(text):
        out.append((lo, len(text), text[lo:]))
    return [x for a, b, t in out for x in _pieces(a, b, t) if x[2]]


def runs(texts: list[str], min_words: int = MIN_WORDS, pair_words: int = PAIR_WORDS, one_words: int = ONE_WORDS) -> tuple[np.ndarray, ...]:
    """Of every run of all texts: number of its text, start, end, and two 64-bit hashes.

    A sentence is hashed once; the hashes of runs of two and three are combined from those of their
    sentences, in order, for all texts together.
    """
    owner, lo, hi, size, digests = [], [], [], [], []
    for i, text in enumerate(texts):
        for a, b, said in sentences(text):
            owner.append(i)
            lo.append(a)
            hi.append(b)
            size.append(said.count(" ") + 1)
            digests.append(xxhash.xxh3_128_digest(said.encode("utf-8", "replace")))
    own, begin, end, words = (np.array(x, np.int64) for x in (owner, lo, hi, size))
    h = np.frombuffer(b"".join(digests), np.uint64).reshape(-1, 2)
    found = []
    ran = h
    for length, least in ((1, one_words), (2, pair_words), (3, min_words)):
        back = length - 1
        n = len(own) - back
        if n <= 0:
            break
        if back:
            ran = (ran[:n] ^ (ran[:n] >> np.uint64(29))) * _MIX + h[back:]
        total = sum(words[k : k + n] for k in range(length))
        some = np.flatnonzero((own[:n] == own[back:]) & (total >= least))
        found.append((own[some], begin[some], end[some + back], ran[some]))
    if not found:
        none = np.zeros(0, np.int64)
        return none, none, none, none.astype(np.uint64), none.astype(np.uint64)
    at, start, stop, keys = (np.concatenate(x) for x in zip(*found, strict=True))
    return at, start, stop, keys[:, 0], keys[:, 1]


def repeated_spans(docs: DataFrame, min_words: int = MIN_WORDS, pair_words: int = PAIR_WORDS, one_words: int = ONE_WORDS) -> DataFrame:
    """doc_id, start_char, end_char, n_runs: the parts of texts to remove, merged where they touch.

    Places are code points of the text; n_runs is how many repeated runs cover the part. Null and
    empty texts have none. Rows that repeat a doc_id count as one text. A null doc_id comes before
    all others. Of several equal places the least (doc_id, start, end) stays. An empty table gives an
    empty table; other columns are not read.

    Texts are read once, and the runs written as a table of small rows. Two shuffles of one small row
    for each run follow; a run that many documents share is counted before the shuffle, and its join
    can be split.
    """
    prepare(docs.sparkSession)
    src = docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].alias("text"))

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for (ids,), texts in doc_chunks(batches):
            at, lo, hi, h1, h2 = runs(texts, min_words, pair_words, one_words)
            if len(at):
                yield pa.RecordBatch.from_arrays(
                    [pa.array(ids, pa.int64()).take(pa.array(at)), pa.array(lo.astype(np.int32)), pa.array(hi.astype(np.int32)), pa.array(h1.view(np.int64)), pa.array((h2 >> np.uint64(32)).astype(np.uint32).view(np.int32))],
                    names=["doc_id", "start_char", "end_char", "h1", "h2"],
                )

    found = stored(src.mapInArrow(emit, "doc_id long, start_char int, end_char int, h1 long, h2 int"))
    place = F.struct("doc_id", "start_char", "end_char")
    many = found.groupBy("h1", "h2").agg(F.min(place).alias("first"), F.count("*").alias("n")).where("n > 1").drop("n")
    later = found.join(many, ["h1", "h2"]).where(~place.eqNullSafe(F.col("first"))).select("doc_id", "start_char", "end_char").distinct()
    behind = F.expr("max(end_char) OVER (PARTITION BY doc_id ORDER BY start_char, end_char ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)")
    part = F.expr("sum(CASE WHEN start_char <= behind THEN 0 ELSE 1 END) OVER (PARTITION BY doc_id ORDER BY start_char, end_char)")
    return (
        later.withColumn("behind", behind).withColumn("part", part)
        .groupBy("doc_id", "part").agg(F.min("start_char").alias("start_char"), F.max("end_char").alias("end_char"), F.count("*").alias("n_runs"))
        .drop("part")
    )


def remove_spans(docs: DataFrame, spans: DataFrame) -> DataFrame:
    """docs with those parts cut out of ``text``; all rows and other columns stay, null texts too."""
    doc, gone, new = free_names(docs, "span_doc", "span_gone", "span_text")
    parts = spans.groupBy(F.col("doc_id").alias(doc)).agg(F.array_sort(F.collect_list(F.struct("start_char", "end_char"))).alias(gone))  # those of one text
    ends = F.concat(F.array(F.lit(0)), F.col(f"{gone}.end_char"))
    starts = F.concat(F.col(f"{gone}.start_char"), F.array(F.length("text")))
    kept = F.array_join(F.zip_with(ends, starts, lambda a, b: F.expr("text").substr(a + 1, F.greatest(b - a, F.lit(0)))), "")
    out = docs.join(parts, docs["doc_id"].eqNullSafe(parts[doc]), "left")
    text = F.when(F.col(gone).isNull() | F.col("text").isNull(), F.col("text")).otherwise(kept)
    return out.withColumn(new, text).select(*(F.col(new).alias("text") if c == "text" else F.col(c) for c in docs.columns))
