"""Benchmark decontamination by q-gram lemma filtering and banded alignment.

Texts and items are lowered and their white space is made single spaces. An item of m code points
occurs in a text if it can be turned into a part of it with at most k = RATE * m edits (fewer for
short items, so that the filter below stays sharp). Such a part shares at least m - Q + 1 - k * Q
q-grams with the item, on diagonals (place in the text less place in the item) at most k apart. So
shared q-grams are counted in diagonal bands of width 2k that overlap by half; bands with enough are
aligned with the item, within the band, and the edits are counted exactly.

Items below MIN_ITEM code points are too short for the filter and for edits to mean much: they occur
where they stand letter for letter, with no letter or digit right before or after them.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from celldex.llm.common import doc_chunks, prepare, stored

#: q-gram length, edits per code point, shortest item searched with edits, code points of items in one pass.
Q, RATE, MIN_ITEM, PASS_CHARS = 8, 0.1, 24, 4_000_000
#: Shared q-grams looked at together; bounds memory where a text repeats a q-gram of an item.
MAX_HITS = 4_000_000

_MUL = np.uint64(0x9E3779B97F4A7C15)
_FILTER_BITS = 22


def normal(text: str) -> str:
    return " ".join(text.lower().replace("\0", " ").split())


def code_points(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)


def gram_hashes(points: np.ndarray, q: int) -> np.ndarray:
    """A hash of each run of q code points."""
    if len(points) < q:
        return np.zeros(0, np.uint64)
    x, size, out, done = points.astype(np.uint64) + np.uint64(1), 1, None, 0
    while True:  # runs of 1, 2, 4, ... code points; those that q is the sum of are put together
        if q & size:
            out = x if out is None else out[: len(x) - done] * _MUL + x[done:] + np.uint64(size)
            done += size
        if done == q:
            break
        x = x[:-size] * (_MUL ^ np.uint64(size)) + (x[size:] ^ (x[size:] >> np.uint64(23)))
        size *= 2
    out = out[: len(points) - q + 1]
    return (out ^ (out >> np.uint64(32))) * _MUL


@dataclass
class Index:
    """q-grams of a bounded set of items: sorted hashes, and for each the (item, place) it stands at."""

    ids: list[int]
    points: list[np.ndarray]
    edits: np.ndarray
    least: np.ndarray
    hashes: np.ndarray
    begin: np.ndarray
    item: np.ndarray
    place: np.ndarray
    present: np.ndarray = field(repr=False)
    short: ahocorasick.Automaton | None = None


def build(items: list[tuple[int, str]], q: int = Q, rate: float = RATE, min_item: int = MIN_ITEM) -> Index:
    """The index of (item_id, normal form); short items get an automaton that gives (item_id, size)."""
    short: dict[str, list[int]] = {}
    for i, t in items:
        if 0 < len(t) < min_item:
            short.setdefault(t, []).append(i)
    automaton = ahocorasick.Automaton() if short else None
    for t, ids in short.items():
        automaton.add_word(t, (ids, len(t)))
    if automaton is not None:
        automaton.make_automaton()
    items = [x for x in items if len(x[1]) >= min_item]
    points = [code_points(t) for _, t in items]
    m = np.array([len(p) for p in points], np.int64)
    edits = np.minimum((rate * m).astype(np.int64), np.maximum((m - q) // (q + q // 4), 0))
    grams = [gram_hashes(p, q) for p in points]
    flat = np.concatenate(grams) if grams else np.zeros(0, np.uint64)
    item = np.repeat(np.arange(len(items)), [len(g) for g in grams])
    place = np.concatenate([np.arange(len(g)) for g in grams]) if grams else np.zeros(0, np.int64)
    order = np.argsort(flat, kind="stable")
    hashes, first = np.unique(flat[order], return_index=True)
    present = np.zeros(1 << _FILTER_BITS, bool)
    present[(hashes >> np.uint64(64 - _FILTER_BITS)).astype(np.int64)] = True
    return Index([i for i, _ in items], points, edits, m - q + 1 - edits * q, hashes, np.append(first, len(flat)), item[order], place[order], present, automaton)


def align(items: list[np.ndarray], regions: list[np.ndarray], width: int) -> tuple[np.ndarray, np.ndarray]:
    """Least edits between each item and any part of its region that begins in its first ``width``
    places and stays on those diagonals; and where the best such part ends.

    All pairs advance together, one code point of the items at a time.
    """
    n, longest = len(items), max(len(p) for p in items)
    pattern = np.zeros((n, longest), np.uint32)
    text = np.zeros((n, longest + width), np.uint32)
    for i, (p, s) in enumerate(zip(items, regions, strict=True)):
        pattern[i, : len(p)] = p
        text[i, : min(len(s), longest + width)] = s[: longest + width]
    lengths = np.array([len(p) for p in items])
    shift = np.arange(width, dtype=np.int32)
    row = np.zeros((n, width), np.int32)
    best, ends = np.full(n, 1 << 30), np.zeros(n, np.int64)
    for i in range(1, longest + 1):
        new = row + (pattern[:, i - 1 : i] != text[:, i - 1 : i - 1 + width])
        new[:, :-1] = np.minimum(new[:, :-1], row[:, 1:] + 1)
        row = np.minimum.accumulate(new - shift, axis=1) + shift
        over = np.flatnonzero(lengths == i)
        if len(over):
            at = row[over].argmin(axis=1)
            best[over], ends[over] = row[over, at], at + i
    return best, ends


def search(index: Index, texts: list[str], q: int = Q) -> list[tuple[int, int, int, int, int]]:
    """(text, item_id, edits, start, end) for each pair of text and item that match, at its best place.

    Places are code points of the normal form of the text.
    """
    found = [(d, index.ids[i], *x) for d, i, *x in _near(index, texts, q)]
    if index.short is not None:
        for d, t in enumerate(map(normal, texts)):
            seen = set()
            for last, (ids, size) in index.short.iter(t):
                lo, hi = last + 1 - size, last + 1
                if ids[0] not in seen and not (lo and t[lo - 1].isalnum()) and not t[hi : hi + 1].isalnum():
                    seen.add(ids[0])
                    found += [(d, i, 0, lo, hi) for i in ids]
    return found


def _near(index: Index, texts: list[str], q: int) -> list[tuple[int, int, int, int, int]]:
    """(text, number of the item, edits, start, end), for items searched with edits."""
    if not index.ids or not len(index.hashes):
        return []
    gap = int(index.edits.max()) + 1  # more edits than any match may have
    docs = [code_points(normal(t)) for t in texts]
    sizes = np.array([len(d) for d in docs], np.int64)
    base = np.cumsum(sizes + gap) - sizes
    flat = np.zeros(int((sizes + gap).sum()) + gap, np.uint32)
    for b, d in zip(base.tolist(), docs, strict=True):
        flat[b : b + len(d)] = d
    got = gram_hashes(flat, q)
    hit = np.flatnonzero(index.present[(got >> np.uint64(64 - _FILTER_BITS)).astype(np.int64)])
    at = np.minimum(np.searchsorted(index.hashes, got[hit]), len(index.hashes) - 1)
    same = index.hashes[at] == got[hit]
    hit, at = hit[same], at[same]
    if not len(hit):
        return []
    count = index.begin[at + 1] - index.begin[at]
    keys_all, sums_all = [], []
    cuts = np.searchsorted(np.cumsum(count), np.arange(MAX_HITS, int(count.sum()) + MAX_HITS, MAX_HITS), "right")
    lo = 0
    wide = np.maximum(index.edits, 1)
    span = np.int64(len(flat) + 2 * int(wide.max()) + max(len(p) for p in index.points) + 8)
    for hi in np.unique(np.append(cuts, len(hit))).tolist():
        if hi <= lo:
            continue
        c = count[lo:hi]
        posting = np.arange(int(c.sum())) + np.repeat(index.begin[at[lo:hi]] - (np.cumsum(c) - c), c)
        who = index.item[posting]
        diagonal = np.repeat(hit[lo:hi], c) - index.place[posting]
        keys, sums = np.unique(who * span + (diagonal + span // 4) // wide[who], return_counts=True)
        keys_all.append(keys)
        sums_all.append(sums)
        lo = hi
    keys, back = np.unique(np.concatenate(keys_all), return_inverse=True)
    sums = np.bincount(back, np.concatenate(sums_all)).astype(np.int64)
    follows = np.zeros(len(keys), np.int64)
    follows[:-1] = np.where(keys[1:] == keys[:-1] + 1, sums[1:], 0)
    before = np.ones(len(keys), bool)
    before[1:] = keys[1:] != keys[:-1] + 1
    # a band is two neighbouring bins; one whose first bin is empty begins at its second
    who = keys // span
    enough = (sums + follows >= index.least[who]) | (before & (sums >= index.least[who]))
    keys, who = keys[enough], who[enough]
    found: dict[tuple[int, int], tuple[int, int, int]] = {}
    for lo in range(0, len(keys), 256):
        part = who[lo : lo + 256]
        k, w = index.edits[part], wide[part]
        start = (keys[lo : lo + 256] % span) * w - span // 4 - k
        width = int((2 * w + 2 * k + 1).max())
        items = [index.points[i] for i in part.tolist()]
        regions = [_cut(flat, s, len(p) + width) for s, p in zip(start.tolist(), items, strict=True)]
        best, ends = align(items, regions, width)
        good = np.flatnonzero(best <= k)
        if not len(good):
            continue
        # the same from behind gives where the part begins
        turned = [regions[g][: ends[g]][::-1] for g in good.tolist()]
        _, back_ends = align([items[g][::-1] for g in good.tolist()], turned, width)
        for g, back_end in zip(good.tolist(), back_ends.tolist(), strict=True):
            end = int(start[g] + ends[g])
            begin = end - int(back_end)
            doc = int(np.searchsorted(base, begin + (end - begin) // 2, "right")) - 1
            key, new = (doc, int(part[g])), (int(best[g]), int(begin - base[doc]), int(end - base[doc]))
            if key not in found or new < found[key]:
                found[key] = new
    return [(d, i, *x) for (d, i), x in found.items()]


def _cut(flat: np.ndarray, start: int, size: int) -> np.ndarray:
    lo, hi = max(start, 0), max(min(start + size, len(flat)), 0)
    part = flat[lo:hi]
    return part if start >= 0 else np.concatenate([np.zeros(min(-start, size), np.uint32), part])


def chunks(items: DataFrame, pass_chars: int = PASS_CHARS) -> Iterator[tuple[list[tuple[int, str]], bool]]:
    """The items (id, normal form), at most pass_chars code points of them (or one longer item) at a
    time, and whether these are the last. The driver holds two such lists at most."""
    held, size, full = [], 0, None
    for r in items.select("item_id", "text").where("text IS NOT NULL").toLocalIterator():
        text = normal(r["text"])
        if held and size + len(text) > pass_chars:
            if full:
                yield full, False
            full, held, size = held, [], 0
        if text:
            held.append((r["item_id"], text))
            size += len(text)
    if full:
        yield full, not held
    if held:
        yield held, True


def find_leaks(docs: DataFrame, items: DataFrame, pass_chars: int = PASS_CHARS) -> DataFrame:
    """doc_id, item_id, edits, start_char, end_char: each item that occurs in a text, at its best place.

    Places count code points of the text in lower case with single spaces. Null or empty texts match
    nothing, nor do null or empty items. Rows that repeat a doc_id or item_id give their rows each;
    other columns are not read; an empty table on either side gives an empty table. Items beyond
    pass_chars code points are searched in further passes over docs: each but the last is written
    before the next is read, so the driver and the workers hold the index of one pass.
    """
    spark = prepare(docs.sparkSession)
    schema = "doc_id long, item_id long, edits int, start_char long, end_char long"
    src = docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].alias("text"))
    out = None
    for held, last in chunks(items, pass_chars):
        shared = spark.sparkContext.broadcast(build(held))

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            for (keys,), texts in doc_chunks(batches):
                rows = search(shared.value, texts)
                yield pa.RecordBatch.from_arrays(
                    [pa.array([keys[r[0]] for r in rows], pa.int64()), *(pa.array([r[i] for r in rows], t) for i, t in ((1, pa.int64()), (2, pa.int32()), (3, pa.int64()), (4, pa.int64())))],
                    names=["doc_id", "item_id", "edits", "start_char", "end_char"],
                )

        found = src.mapInArrow(run, schema)
        if not last:
            found = stored(found)
            shared.destroy()
        out = found if out is None else out.unionByName(found)
    return spark.createDataFrame([], schema) if out is None else out


def keep_clean(docs: DataFrame, items: DataFrame, pass_chars: int = PASS_CHARS) -> DataFrame:
    """The rows of docs in whose text no item occurs, with all their columns; passes as in find_leaks."""
    spark = prepare(docs.sparkSession)
    at = docs.columns.index("text")
    for held, last in chunks(items, pass_chars):
        shared = spark.sparkContext.broadcast(build(held))

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                clean = np.ones(batch.num_rows, bool)
                done = 0
                for _, texts in doc_chunks([pa.RecordBatch.from_arrays([batch.column(at)], names=["text"])], text=0):
                    for r in search(shared.value, texts):
                        clean[done + r[0]] = False
                    done += len(texts)
                yield batch.filter(pa.array(clean))

        docs = docs.mapInArrow(run, docs.schema)
        if not last:
            docs = stored(docs)
            shared.destroy()
    return docs
