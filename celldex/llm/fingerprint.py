"""Document fingerprints from randomised lexicons of mid-frequency terms.

Terms are runs of letters and digits in lower case. The lexicon keeps the terms whose document
frequency, as a share of all documents, lies in a band: neither so common that they say little nor so
rare that they are noise. Each of ``LEXICONS`` random sub-lexicons holds a term with probability
1 / SPARSE. A document's distinct terms in a sub-lexicon are sorted and hashed; the fingerprint is
these hashes in hexadecimal (a dash where a sub-lexicon has no term of the document). Documents are
as like as the share of sub-lexicons with a term of either that give them the same hash.
"""

from __future__ import annotations

import hashlib
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
import xxhash
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from celldex.llm.common import prepare, range_bounds, run_of, shuffle_partitions

#: Sub-lexicons; one in SPARSE terms is in each; the band of document frequencies, as shares.
LEXICONS, SPARSE, LOW, HIGH = 64, 128, 0.001, 0.1
#: Terms that a worker counts before it hands the counts on.
MAX_TERMS = 400_000
#: No lexicon may be larger: it is broadcast. Terms in at least a share LOW of all documents are
#: at most (mean distinct terms of a document) / LOW, which is independent of the corpus size.
MAX_LEXICON = 4_000_000

_TERM = regex.compile(r"[\p{L}\p{N}]+")
#: The same for lower-case ASCII, where the standard library's faster search finds the same runs.
_ASCII = re.compile(r"[a-z0-9]+")
_MUL = np.uint64(0x9E3779B97F4A7C15)


class _Hashes(dict):
    """Hashes of the terms met so far."""

    def __missing__(self, word: str) -> int:
        h = self[word] = xxhash.xxh3_64_intdigest(word.encode("utf-8", "replace"))
        return h


_SEEN = _Hashes()


def terms_of(text: str) -> set[str]:
    """The distinct terms of a text."""
    low = text.lower()
    return set((_ASCII if low.isascii() else _TERM).findall(low))


def hashes_of(words: set[str]) -> np.ndarray:
    """Hashes of distinct terms, sorted."""
    if len(_SEEN) > 500_000:
        _SEEN.clear()
    out = np.fromiter(map(_SEEN.__getitem__, words), np.uint64, len(words))
    out.sort()
    return out


def term_hashes(text: str) -> np.ndarray:
    """Hashes of the distinct terms of a text, sorted."""
    return hashes_of(terms_of(text))


def both_terms(text: str, following: str) -> tuple[set[str], set[str]]:
    """terms_of() a text and of edit(text, following); what both begin with is searched once.

    It is cut off at a space, which ends a term and what decides the lower case of a letter before it.
    """
    half = len(text) // 2
    at = max(text.rfind(" ", 0, len(text) - half), 0)
    common = terms_of(text[:at])
    return common | terms_of(text[at:]), common | terms_of(text[at : len(text) - half] + following[:half])


def lexicon(docs: DataFrame, low: float = LOW, high: float = HIGH) -> np.ndarray:
    """Sorted hashes of the terms in the band, from the document frequencies over all documents."""
    spark = prepare(docs.sparkSession)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: Counter[str] = Counter()

        def batch_of() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([xxhash.xxh3_64_intdigest(w.encode("utf-8", "replace")) for w in held], pa.uint64()).view(pa.int64()), pa.array(held.values(), pa.int64())], names=["term", "docs"])

        for batch in batches:
            for text in batch.column(0).to_pylist():
                held.update(terms_of(text or ""))
                if len(held) > MAX_TERMS:
                    yield batch_of()
                    held = Counter()
        if held:
            yield batch_of()

    n = docs.count()
    counted = docs.select("text").mapInArrow(count, "term long, docs long").groupBy("term").agg(F.sum("docs").alias("docs"))
    band = counted.where((F.col("docs") >= max(2.0, low * n)) & (F.col("docs") <= max(2.0, high * n))).select("term")
    got = [r[0] for r in band.limit(MAX_LEXICON + 1).toLocalIterator()]
    if len(got) > MAX_LEXICON:
        raise ValueError(f"the lexicon has more than {MAX_LEXICON} terms; raise low")
    return np.sort(np.array(got, np.int64).view(np.uint64))


_SALT = np.random.default_rng(77).integers(0, 1 << 63, LEXICONS, np.int64).astype(np.uint64) * np.uint64(2) + np.uint64(1)


def members(lex: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The terms of a lexicon that are in a sub-lexicon, and the sub-lexicons of each as the bits of one number."""
    masks = np.zeros(len(lex), "<u8")
    for lo in range(0, len(lex), 65536):
        part = lex[lo : lo + 65536]
        for i, salt in enumerate(_SALT):
            mixed = part * salt
            mixed ^= mixed >> np.uint64(32)
            masks[lo : lo + 65536] |= (((mixed * _MUL) >> np.uint64(40)) % np.uint64(SPARSE) == 0).astype("<u8") << np.uint64(i)
    return lex[masks != 0], masks[masks != 0]


def fingerprint(terms: np.ndarray, lex: np.ndarray | tuple[np.ndarray, np.ndarray]) -> str:
    """The fingerprint of sorted distinct term hashes, by a lexicon or its members().

    A text without a term in any sub-lexicon gets ``=`` and a hash of all its terms.
    """
    words, masks = members(lex) if isinstance(lex, np.ndarray) else lex
    if not len(terms) or not len(words):
        return f"={xxhash.xxh3_64_hexdigest(terms.astype('<u8').tobytes())}"
    at = np.minimum(np.searchsorted(words, terms), len(words) - 1)
    at = at[words[at] == terms]
    if not len(at):
        return f"={xxhash.xxh3_64_hexdigest(terms.astype('<u8').tobytes())}"
    row, col = np.nonzero(np.unpackbits(masks[at].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").T)
    cuts = np.searchsorted(row, np.arange(LEXICONS + 1)).tolist()
    kept = memoryview(words[at][col].astype("<u8").tobytes())
    return ".".join([f"{xxhash.xxh32_intdigest(kept[8 * lo : 8 * hi]):08x}" if lo < hi else "-" for lo, hi in zip(cuts, cuts[1:], strict=False)])


def likeness(a: str, b: str) -> float:
    """Share of sub-lexicons with a term of either text in which both have the same hash; where
    one has no term in any, 1 for equal fingerprints and else 0."""
    if a[0] == "=" or b[0] == "=":
        return float(a == b)
    pairs = [(x, y) for x, y in zip(a.split("."), b.split("."), strict=True) if x != "-" or y != "-"]
    return sum(x == y for x, y in pairs) / len(pairs)


def fingerprints(docs: DataFrame, lex: np.ndarray | None = None) -> DataFrame:
    """doc_id, fingerprint of every row; null texts count as empty. No shuffle but the lexicon's."""
    spark = prepare(docs.sparkSession)
    shared = spark.sparkContext.broadcast(members(lexicon(docs) if lex is None else lex))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = [fingerprint(term_hashes(t or ""), shared.value) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(got, pa.string())], names=["doc_id", "fingerprint"])

    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].alias("text")).mapInArrow(run, "doc_id long, fingerprint string")


def edit(text: str, following: str) -> str:
    """text with its last half (rounded down) replaced by as many code points of the next text."""
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


def compare_with_next(docs: DataFrame, lex: np.ndarray | None = None) -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next.

    The next document is the one after it in ascending doc_id (null first, equal numbers in an
    order that their texts alone decide; after the last: the first). Texts are shuffled once, compressed, into runs of the
    order; the first document of a run also goes to the run before it, so that runs are complete and
    no run is held in memory. Null texts count as empty; an empty table gives an empty table.
    """
    spark = prepare(docs.sparkSession)
    shared = spark.sparkContext.broadcast(members(lexicon(docs) if lex is None else lex))
    src = docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].alias("text"))
    bounds = range_bounds(src, "doc_id", shuffle_partitions(spark))
    first = src.select(F.min("doc_id").alias("m"), F.max(F.col("doc_id").isNull()).alias("any_null")).first()
    least = None if first["any_null"] else first["m"]

    def squeeze(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        small = zstandard.ZstdCompressor(level=3)
        for batch in batches:
            got = pa.array([small.compress((t or "").encode("utf-8", "surrogatepass")) for t in batch.column(1).to_pylist()], pa.binary())
            yield pa.RecordBatch.from_arrays([batch.column(0), got], names=["doc_id", "text"])

    last = len(bounds)
    own = F.col("own")
    starts = F.col("doc_id").isin(bounds) if 0 < last <= 400 else F.col("doc_id") == F.element_at(F.lit(bounds or [0]), F.greatest(own, F.lit(1)))
    copies = F.when(F.col("doc_id").eqNullSafe(F.lit(least).cast("long")), F.array(own, F.lit(last + 1))).when(starts & (own > 0), F.array(own, -own)).otherwise(F.array(own))
    placed = (
        src.mapInArrow(squeeze, "doc_id long, text binary")
        .withColumn("own", run_of(F.col("doc_id"), bounds))
        .withColumn("run", F.explode(copies))
        # a copy for the run before: -own stands for run own - 1; last + 1 for the end of the last run
        .withColumn("guest", (F.col("run") < 0) | (F.col("run") > last))
        .withColumn("run", F.when(F.col("run") < 0, -F.col("run") - 1).when(F.col("run") > last, F.lit(last)).otherwise(F.col("run")).cast("int"))
        .drop("own")
        .repartitionById(last + 1, F.col("run"))
        .sortWithinPartitions("run", "guest", "doc_id", "text")
    )

    def mark_of(text: str) -> str:
        return fingerprint(term_hashes(text), shared.value)

    def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        large = zstandard.ZstdDecompressor()
        held: tuple | None = None  # (doc_id, text, run)
        ready: tuple | None = None  # a row that waits for the fingerprint of the text held
        done = False  # has the run met its first guest?
        for batch in batches:
            rows: list[tuple] = []
            for doc, raw, run, guest in zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True):
                if held is not None and held[2] != run:
                    rows += [(*ready, likeness(ready[3], mark_of(held[1])))] if ready else []
                    held, ready, done = None, None, False
                if guest and done:
                    continue
                text = large.decompress(raw).decode("utf-8", "surrogatepass")
                if held is not None:
                    mark, new = (fingerprint(hashes_of(x), shared.value) for x in both_terms(held[1], text))
                    rows += [(*ready, likeness(ready[3], mark))] if ready else []
                    changed = edit(held[1], text)
                    ready = (held[0], len(held[1]), hashlib.sha256(changed.encode("utf-8", "replace")).hexdigest(), mark, new, likeness(mark, new))
                held, done = (doc, text, run), guest
                if guest and ready:
                    rows.append((*ready, likeness(ready[3], mark_of(text))))
                    ready = None
            yield pa.RecordBatch.from_pylist([dict(zip(_OUT.names, r, strict=True)) for r in rows], schema=_OUT)
        if ready:
            yield pa.RecordBatch.from_pylist([dict(zip(_OUT.names, (*ready, likeness(ready[3], mark_of(held[1]))), strict=True))], schema=_OUT)

    return placed.select("doc_id", "text", "run", "guest").mapInArrow(walk, "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")


_OUT = pa.schema([("doc_id", pa.int64()), ("n_chars", pa.int64()), ("edited_sha256", pa.string()), ("fingerprint", pa.string()), ("edited_fingerprint", pa.string()), ("near_edited", pa.float64()), ("near_next", pa.float64())])
