"""Near-duplicate classes: consistent weighted sampling over TF-IDF word shingles.

A text is lowered and split at white space; its features are runs of ``WIDTH`` words (a shorter text
is one run), each weighted by how often it occurs times its inverse document frequency. Likeness is
weighted Jaccard: the sum of the smaller weights over the sum of the larger ones.

1. Document frequencies are counted over all documents in a sketch of fixed size: ``DF_ROWS`` rows of
   2^DF_BITS counters. A shingle's frequency is the least of its counters less the mean load of a
   counter, and at least the sketch's error, four standard deviations of that load. So shingles too
   rare for the sketch to tell apart all have one weight, instead of the noise of their counters, and
   the frequent ones, which TF-IDF is about, have theirs.
2. Equal word sequences are one text from here on; the least doc_id stands for them.
3. ``BANDS`` keys of ``ROWS`` improved consistent weighted samples each put texts into buckets. A
   sample agrees between two texts with a probability equal to their likeness.
4. Of buckets with the same texts one is taken. In each, the text that meets most others in all
   buckets, the pivot, is compared with all others, exactly; likenesses of the threshold or more are
   links. Their connected components are the first classes.
5. Buckets of three or more texts may hide further links, between texts of different classes. Texts
   outside of a bucket's largest class are compared with all of the bucket in bounded blocks (about
   2 * BLOCK texts or 2 * BLOCK_CHARS code points in a task's memory): the work is the bucket's size
   times the number of those texts. A block gives a spanning forest of its links, never all pairs. So
   no link between texts that share a bucket is lost, whatever the bucket's size.

The chance that two texts at exactly the threshold share no bucket is (1 - 0.8^3)^12 < 0.0002.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from celldex.llm.common import CHUNK_CHARS, cut, doc_chunks, free_names, hot_keys, join_split, prepare
from celldex.llm.components import components

WIDTH, THRESHOLD, DF_ROWS, DF_BITS, BANDS, ROWS = 5, 0.8, 2, 19, 12, 3
#: Texts of a block, and code points of a block of longer texts, on average.
BLOCK, BLOCK_CHARS = 512, 1 << 19
#: Bits of a hashed shingle; the rest of 64 hold the number of its text in a run of texts.
SHINGLE_BITS = 44
#: Random triples for each sample; a shingle picks one by its hash.
TRIPLE_BITS, SEED = 14, 20240501
#: Counters that one row of the frequency table carries between tasks.
SLICE = 1 << 14

_MUL = np.uint64(0x9E3779B97F4A7C15)
#: Odd numbers that place shingles in the rows of the sketch.
_ROW_MUL = np.random.default_rng(20240502).integers(1, 1 << 62, 8, np.int64).astype(np.uint64) * np.uint64(4) + np.uint64(3)
#: Is a code point white space, as str.split() sees it? All are below 0x3001.
_SPACE = np.array([chr(c).isspace() for c in range(0x3001)] + [False])
#: Powers of _MUL, as many as the longest word so far has code points, and more.
_POWERS = np.zeros(0, np.uint64)


def word_hashes(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of the words of all texts, lowered and split at white space; words per text.

    A word's hash is a polynomial in its mixed code points, computed for all texts at once.
    """
    global _POWERS
    low = [t.lower() for t in texts]
    sizes = np.array([len(t) for t in low], np.int64)
    points = np.frombuffer((" ".join(low) + " ").encode("utf-32-le", "surrogatepass"), np.uint32)
    gap = _SPACE[np.minimum(points, len(_SPACE) - 1)]
    begin = np.flatnonzero(gap[:-1] & ~gap[1:]) + 1
    if not gap[0]:
        begin = np.concatenate([[0], begin])
    end = np.flatnonzero(~gap[:-1] & gap[1:]) + 1
    long = end - begin
    within = np.arange(int(long.sum())) - np.repeat(np.cumsum(long) - long, long)
    need = int(long.max(initial=0))
    if need > len(_POWERS):
        _POWERS = np.multiply.accumulate(np.concatenate([[np.uint64(1)], np.full(2 * need, _MUL)]))
    x = (points[~gap] + np.uint64(1)) * _MUL
    x ^= x >> np.uint64(31)
    x *= _POWERS[within]
    got = np.add.reduceat(x, np.cumsum(long) - long) if len(begin) else np.zeros(0, np.uint64)
    got = (got ^ (got >> np.uint64(32))) * _MUL
    starts = np.cumsum(sizes + 1) - (sizes + 1)  # each text is followed by one space
    return got, np.diff(np.append(np.searchsorted(begin, starts), len(begin)))


def features(texts: list[str], width: int = WIDTH) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Distinct hashed shingles of each text, sorted, how often each occurs in it, its text, and words
    per text."""
    done, parts = 0, []
    while not parts or done < len(texts):  # in runs, for the memory that hashing takes
        upto, size = done, 0
        while upto < len(texts) and (upto == done or size + len(texts[upto]) <= CHUNK_CHARS):
            size += len(texts[upto])
            upto += 1
        flat, sizes = word_hashes(texts[done:upto])
        got, tf, owner = _features(flat, sizes, width)
        parts.append((got, tf, owner + done, sizes))
        done = upto
    return tuple(np.concatenate(x) for x in zip(*parts, strict=True))


def _features(flat: np.ndarray, sizes: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    begin = np.cumsum(sizes) - sizes
    count = np.where(sizes == 0, 0, np.maximum(sizes - width + 1, 1))
    owner = np.repeat(np.arange(len(sizes)), count)
    at = np.arange(len(owner)) - np.repeat(np.cumsum(count) - count, count) + begin[owner]
    padded = np.concatenate([flat, np.zeros(width, np.uint64)])
    short = np.flatnonzero((sizes > 0) & (sizes < width))
    out = np.zeros(len(owner), np.uint64)
    for i in range(width):
        nth = padded[at + i]
        if len(short):
            of_short = (np.cumsum(count) - count)[short]
            nth[of_short[sizes[short] <= i]] = 1
        out = out * _MUL + nth
        out ^= out >> np.uint64(31)
    low = np.uint64(64 - SHINGLE_BITS)
    key = (owner.astype(np.uint64) << np.uint64(SHINGLE_BITS)) | (out * _MUL >> low)
    key.sort()
    new = np.ones(len(key), bool)
    new[1:] = key[1:] != key[:-1]
    first = np.flatnonzero(new)
    key = key[first]
    return key & np.uint64((1 << SHINGLE_BITS) - 1), np.diff(np.append(first, len(owner))), (key >> np.uint64(SHINGLE_BITS)).astype(np.int64)


def counters_of(shingle: np.ndarray, rows: int = DF_ROWS, bits: int = DF_BITS) -> list[np.ndarray]:
    """The place of each shingle in each row of the sketch."""
    return [((shingle * _ROW_MUL[r]) >> np.uint64(64 - bits)).astype(np.int64) for r in range(rows)]


def document_frequencies(docs: DataFrame, width: int = WIDTH, rows: int = DF_ROWS, bits: int = DF_BITS) -> tuple[np.ndarray, int]:
    """The counters, one row each, of how many texts hold their shingles; and the number of texts."""
    prepare(docs.sparkSession)
    size, step = rows << bits, min(SLICE, 1 << bits)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, n = np.zeros((rows, 1 << bits), np.int64), 0
        for _, texts in doc_chunks(batches, text=0):
            for r, at in enumerate(counters_of(features(texts, width)[0], rows, bits)):
                total[r] += np.bincount(at, minlength=1 << bits)
            n += len(texts)
        if n:
            slices = total.reshape(-1, step).astype("<u4")
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(slices), dtype=np.int32)), pa.array([n] * len(slices), pa.int64()), pa.array([x.tobytes() for x in slices])], names=["slice", "docs", "counts"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list] = {}
        for batch in batches:
            for k, n, raw in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
                x = np.frombuffer(raw, "<u4" if len(raw) == 4 * step else "<i8")
                mine = held.setdefault(k, [0, np.zeros(step, np.int64)])
                mine[0] += n
                mine[1] += x
        if held:
            yield pa.RecordBatch.from_arrays([pa.array(list(held), pa.int32()), pa.array([v[0] for v in held.values()], pa.int64()), pa.array([v[1].astype("<i8").tobytes() for v in held.values()])], names=["slice", "docs", "counts"])

    shape = "slice int, docs long, counts binary"
    partial = docs.select("text").mapInArrow(count, shape)
    df, n = np.zeros(size, np.int64), 0
    for r in partial.repartition("slice").mapInArrow(add, shape).toLocalIterator():  # rows * 2^bits numbers in all
        df[r["slice"] * step : (r["slice"] + 1) * step] += np.frombuffer(r["counts"], "<i8")
        n = max(n, r["docs"])
    return df.reshape(rows, -1), n


def idf_table(df: np.ndarray, n: int) -> np.ndarray:
    """Inverse document frequency for each counter; a shingle's is the largest of its counters'."""
    load = df.sum(axis=1, keepdims=True) / df.shape[1]
    known = np.maximum(df - load, 4 * np.sqrt(load) + 1)
    return (np.log((1.0 + n) / (1.0 + known)) + 1.0).clip(1.0).astype(np.float32)


def idf_of(shingle: np.ndarray, table: np.ndarray) -> np.ndarray:
    got = [row[at] for row, at in zip(table, counters_of(shingle, len(table), table.shape[1].bit_length() - 1), strict=True)]
    return np.maximum.reduce(got)


class Sampler:
    """Improved consistent weighted sampling with random triples from a fixed seed."""

    def __init__(self, samples: int = BANDS * ROWS):
        rng = np.random.default_rng(SEED)
        shape = (samples, 1 << TRIPLE_BITS)
        self.r = rng.gamma(2, 1, shape).astype(np.float32)
        self.log_c = np.log(rng.gamma(2, 1, shape)).astype(np.float32)
        self.beta = rng.random(shape, np.float32)
        self.pick = rng.integers(1, 1 << 63, samples, np.int64).astype(np.uint64) * np.uint64(2) + np.uint64(1)

    def bands(self, shingle: np.ndarray, weight: np.ndarray, begin: np.ndarray, bands: int = BANDS, rows: int = ROWS) -> np.ndarray:
        """A 64-bit key for each text (they begin at ``begin``, none is empty) and band."""
        log_w = np.log(weight).astype(np.float32)
        size = np.diff(np.append(begin, len(shingle)))
        keys = np.zeros((len(begin), bands), np.uint64)
        tie = (shingle >> np.uint64(SHINGLE_BITS - 24)).astype(np.float32) * np.float32(1e-5 / (1 << 24))
        for k in range(bands * rows):
            at = ((shingle * self.pick[k]) >> np.uint64(64 - TRIPLE_BITS)).astype(np.int64)
            r, beta = self.r[k][at], self.beta[k][at]
            t = np.floor(log_w / r + beta)
            a = self.log_c[k][at] - r * (t - beta + 1) + tie
            least = np.minimum.reduceat(a, begin)
            hit = np.flatnonzero(a == np.repeat(least, size))
            who = np.searchsorted(begin, hit, "right") - 1
            first = np.ones(len(who), bool)
            first[1:] = who[1:] != who[:-1]
            hit = hit[first]
            sample = (shingle[hit] + t[hit].astype(np.int64).astype(np.uint64)) * _MUL
            band = k // rows
            keys[:, band] = (keys[:, band] ^ (sample >> np.uint64(17)) ^ sample) * self.pick[k]
        return keys


_SAMPLER: list[Sampler] = []


def _sampler() -> Sampler:
    if not _SAMPLER:
        _SAMPLER.append(Sampler())
    return _SAMPLER[0]


def signatures(docs: DataFrame, idf: Broadcast, width: int = WIDTH) -> DataFrame:
    """Of (doc_id, text, x): doc_id, x, h1, h2 (of the word sequence), bands (empty if the text has no word)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sampler = _sampler()
        for (keys, said), texts in doc_chunks(batches):
            flat, sizes = word_hashes(texts)
            got, tf, owner = _features(flat, sizes, width)
            begin = np.searchsorted(owner, np.flatnonzero(sizes))
            bands = np.zeros((0, BANDS), np.uint64)
            if len(got):
                bands = sampler.bands(got, tf * idf_of(got, idf.value), begin)
            ends = np.concatenate([[0], np.cumsum(np.where(sizes > 0, BANDS, 0))])
            cuts = np.concatenate([[0], np.cumsum(sizes) * 8]).tolist()
            words = flat.astype("<u8").tobytes()
            whole = [xxhash.xxh3_128_digest(words[lo:hi]) for lo, hi in zip(cuts, cuts[1:], strict=False)]
            two = np.frombuffer(b"".join(whole), "<i8").reshape(-1, 2)
            yield pa.RecordBatch.from_arrays(
                [pa.array(keys, pa.int64()), pa.array(said, pa.int64()), pa.array(two[:, 0]), pa.array(two[:, 1]), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(bands.reshape(-1).view(np.int64)))],
                names=["doc_id", "x", "h1", "h2", "bands"],
            )

    return docs.select("doc_id", "text", "x").mapInArrow(run, "doc_id long, x long, h1 long, h2 long, bands array<long>")


class Weighted:
    """The distinct shingles of one text, with their weights, sorted."""

    __slots__ = ("keys", "total", "weights")

    def __init__(self, text: str, idf: np.ndarray, width: int):
        self.keys, tf, _, _ = features([text], width)
        self.weights = tf * idf_of(self.keys, idf).astype(np.float64)
        self.total = float(self.weights.sum())

    def likeness(self, other: Weighted) -> float:
        small, large = sorted((self, other), key=lambda x: len(x.keys))
        at = np.searchsorted(large.keys, small.keys)
        at[at == len(large.keys)] = 0
        hit = large.keys[at] == small.keys if len(large.keys) else np.zeros(0, bool)
        both = float(np.minimum(small.weights[hit], large.weights[at[hit]]).sum())
        return both / (self.total + other.total - both) if both else 0.0


def verify(pairs: DataFrame, idf: Broadcast, threshold: float, width: int) -> DataFrame:
    """Of (a, b, text_a, text_b), the (a, b) with a likeness of the threshold or more."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, left = None, None
        for batch in batches:
            a, b, ta, tb = (batch.column(i).to_pylist() for i in range(4))
            keep = []
            for i in range(len(a)):
                if a[i] != last:
                    last, left = a[i], Weighted(ta[i] or "", idf.value, width)
                keep.append(left.likeness(Weighted(tb[i] or "", idf.value, width)) >= threshold)
            yield batch.select([0, 1]).filter(pa.array(keep, pa.bool_()))

    return pairs.select("a", "b", "text_a", "text_b").mapInArrow(run, "a long, b long")


def block_links(units: DataFrame, idf: Broadcast, threshold: float, width: int) -> DataFrame:
    """Of (bucket, lo, hi, node, component, text), sorted by unit: a spanning forest of the links.

    A unit holds the texts of one or two blocks of a bucket, so its size is bounded. Links inside a
    component are not looked for.
    """

    def forest(nodes: list[int], comps: list[int], texts: list[str]) -> Iterator[tuple[int, int]]:
        if len(set(comps)) < 2:
            return
        keys, tf, owner, _ = features(texts, width)
        weight = tf * idf_of(keys, idf.value).astype(np.float64)
        n = len(nodes)
        total = np.bincount(owner, weight, n)
        # feature copies: the smaller of two counts is the number of copies that both have
        copy = np.repeat(np.arange(len(keys)), tf)
        nth = np.arange(len(copy)) - np.repeat(np.cumsum(tf) - tf, tf)
        full = keys[copy] + nth.astype(np.uint64) * _MUL
        _, column, seen = np.unique(full, return_inverse=True, return_counts=True)
        shared = seen[column] > 1
        rows, unit, cols = owner[copy][shared], (weight / tf)[copy][shared], column[shared]
        cols = np.unique(cols, return_inverse=True)[1]
        comp = np.array(comps)
        kinds, often = np.unique(comp, return_counts=True)
        outer = np.flatnonzero(comp != kinds[often.argmax()])  # a link has an end outside of the largest component
        both = np.zeros((len(outer), n))
        order = np.argsort(cols, kind="stable")
        rows, unit, cols = rows[order], unit[order], cols[order]
        step = 1024
        for lo in range(0, int(cols[-1]) + 1 if len(cols) else 0, step):
            i, j = np.searchsorted(cols, (lo, lo + step))
            m = np.zeros((n, step), np.float32)
            m[rows[i:j], cols[i:j] - lo] = np.sqrt(unit[i:j])
            both += m[outer] @ m.T
        up = {c: c for c in set(comps)}
        exact: dict[int, Weighted] = {}

        def find(c: int) -> int:
            while up[c] != c:
                up[c] = up[up[c]]
                c = up[c]
            return c

        for k, p in enumerate(outer.tolist()):
            like = both[k] / np.maximum(total[p] + total - both[k], 1e-12)
            for q in np.flatnonzero((like >= threshold - 1e-5) & (comp != comps[p])).tolist():
                a, b = find(comps[p]), find(comps[q])
                if a != b:
                    if abs(like[q] - threshold) < 1e-4:  # single precision cannot tell
                        for x in (p, q):
                            exact.setdefault(x, Weighted(texts[x], idf.value, width))
                        if exact[p].likeness(exact[q]) < threshold:
                            continue
                    up[a] = b
                    yield nodes[p], nodes[q]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unit, held = None, ([], [], [])

        def done() -> pa.RecordBatch:
            links = list(forest(*held))
            return pa.RecordBatch.from_arrays([pa.array([x[i] for x in links], pa.int64()) for i in (0, 1)], names=["a", "b"])

        for batch in batches:
            for *key, node, comp, text in zip(*(batch.column(i).to_pylist() for i in range(7)), strict=True):
                if key != unit:
                    if len(held[0]) > 1:
                        yield done()
                    unit, held = key, ([], [], [])
                for x, v in zip(held, (node, comp, text or ""), strict=True):
                    x.append(v)
        if len(held[0]) > 1:
            yield done()

    return units.select("band", "key", "lo", "hi", "node", "component", "text").mapInArrow(run, "a long, b long")


def near_duplicates(docs: DataFrame, threshold: float = THRESHOLD, width: int = WIDTH) -> DataFrame:
    """doc_id, class_id: the least doc_id of those linked, through any number of links, with it.

    A row for each row of docs. Null texts count as empty; texts without a word are copies of each
    other. Rows with a null doc_id, and those that repeat a doc_id with the same or another text, are
    compared like any other; a class without any doc_id has a null class_id. An empty table gives an
    empty table. Other columns are not read.
    """
    signed, classes = _classes(docs, threshold, width)
    return signed.select("doc_id", "h1", "h2").join(classes.select("h1", "h2", "class_id"), ["h1", "h2"]).select("doc_id", "class_id")


def _classes(docs: DataFrame, threshold: float, width: int) -> tuple[DataFrame, DataFrame]:
    """(doc_id, x, h1, h2) of every row; (h1, h2, first, class_id, head) of every different text, where
    first and head are the (doc_id, x) of the text's and the class's first row, x being a text hash."""
    spark = prepare(docs.sparkSession)
    src = docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].alias("text"), F.xxhash64(docs["text"]).alias("x"))
    idf = spark.sparkContext.broadcast(idf_table(*document_frequencies(src, width)))  # DF_ROWS * 2^DF_BITS numbers
    signed = cut(signatures(src, idf, width))

    # nulls sort first, and a class is named by a number if it has one
    first = F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "x")).alias("first")
    texts = cut(signed.groupBy("h1", "h2").agg(first, F.first("bands").alias("bands")).withColumn("node", F.monotonically_increasing_id()))
    members = texts.select("node", F.posexplode("bands").alias("band", "key"))
    sized = cut(members.groupBy("band", "key").agg(F.count("*").alias("n")).where("n > 1"))
    met = cut(join_split(members, sized, ["band", "key"], hot_keys(sized), ["node"]))
    # the text that meets most others is the most likely one to be like them all
    ranked = met.join(met.groupBy("node").agg(F.sum("n").alias("meets")), "node")
    marks = [F.expr(f"bit_xor(xxhash64(node, {i}))").alias(f"m{i}") for i in (0, 1)]
    filled = ranked.groupBy("band", "key").agg(F.first("n").alias("n"), F.expr("max_by(node, struct(meets, -node))").alias("pivot"), *marks)
    # one bucket of those that hold the same texts
    chosen = cut(filled.groupBy("n", "m0", "m1", "pivot").agg(F.min(F.struct("band", "key")).alias("b")).select("b.band", "b.key", "n", "pivot"))
    held = cut(join_split(met.drop("n"), chosen, ["band", "key"], hot_keys(chosen), ["node"]))
    wanted = held.select("node").distinct().join(texts.select("node", F.col("first.doc_id").alias("of"), F.col("first.x").alias("said")), "node")
    known = src.join(wanted, src["doc_id"].eqNullSafe(wanted["of"]) & (src["x"] == wanted["said"]))
    known = cut(known.select("node", "text").dropDuplicates(["node"]))

    links = cut(_verified(held.where("node <> pivot").select(F.col("pivot").alias("a"), F.col("node").alias("b")).distinct(), known, idf, threshold, width))
    found = cut(components(links))

    several = held.where("n > 2").select("band", "key", "node").join(known.select("node", F.length("text").alias("chars")), "node")
    more = cut(block_links(_units(_placed(several, found), known), idf, threshold, width))
    if not more.isEmpty():
        found = _joined(found, more)

    named = texts.select("h1", "h2", "first", "node").join(found, "node", "left").withColumn("component", F.coalesce("component", "node"))
    heads = named.groupBy("component").agg(F.min("first").alias("head"))
    return signed, named.join(heads, "component").select("h1", "h2", "first", F.col("head.doc_id").alias("class_id"), "head")


def _verified(pairs: DataFrame, known: DataFrame, idf: Broadcast, threshold: float, width: int) -> DataFrame:
    """The links among different pairs (a, b)."""
    pairs = pairs.join(known.select(F.col("node").alias("b"), F.col("text").alias("text_b")), "b")
    hot = hot_keys(pairs.groupBy("a").agg(F.count("*").alias("n")))
    pairs = join_split(pairs, known.select(F.col("node").alias("a"), F.col("text").alias("text_a")), ["a"], hot, ["b"])
    return verify(pairs.sortWithinPartitions("a"), idf, threshold, width)


def _placed(several: DataFrame, found: DataFrame) -> DataFrame:
    """Members of the buckets with more than one component: band, key, node, component, main (the
    bucket's largest component), inner, outer (blocks inside and outside of it)."""
    labelled = several.join(found, "node", "left").withColumn("component", F.coalesce("component", "node"))
    sizes = labelled.groupBy("band", "key", "component").agg(F.count("*").alias("m"), F.sum(F.coalesce("chars", F.lit(0))).alias("said"))
    top = F.max(F.struct("m", "component", "said")).alias("top")
    blocks = lambda m, said: F.greatest(F.ceil(m / BLOCK), F.ceil(said / BLOCK_CHARS)).cast("int")
    main = sizes.groupBy("band", "key").agg(top, F.sum("m").alias("n"), F.sum("said").alias("said")).where("top.m < n").select(
        "band", "key", F.col("top.component").alias("main"), "n",
        blocks(F.col("top.m"), F.col("top.said")).alias("inner"), blocks(F.col("n") - F.col("top.m"), F.col("said") - F.col("top.said")).alias("outer"),
    )
    main = cut(main)
    return join_split(labelled, main, ["band", "key"], hot_keys(main), ["node"])


def _joined(found: DataFrame, links: DataFrame) -> DataFrame:
    """found after the components at the ends of links (a, b) became one."""
    of_a, of_b = (found.select(F.col("node").alias(c), F.col("component").alias(f"c{c}")) for c in "ab")
    edges = links.join(of_a, "a", "left").join(of_b, "b", "left")
    ends = edges.select(F.coalesce("ca", "a").alias("a"), F.coalesce("cb", "b").alias("b"))
    moved = cut(components(ends).select(F.col("node").alias("was"), F.col("component").alias("to")))
    every = found.unionByName(moved.join(found.select(F.col("node").alias("was")), "was", "left_anti").select(F.col("was").alias("node"), F.col("was").alias("component")))
    return cut(every.join(moved, every["component"] == moved["was"], "left").select("node", F.coalesce("to", "component").alias("component")))


def _units(placed: DataFrame, known: DataFrame) -> DataFrame:
    """band, key, lo, hi, node, component, text: blocks of texts outside of a bucket's largest component
    (lo), each with one block (hi) of those inside, or with a later one of those outside."""
    dealt = placed.withColumn("h", F.xxhash64("node", F.lit(7)))
    dealt = dealt.withColumn("mine", F.when(F.col("component") == F.col("main"), F.pmod("h", "inner")).otherwise(F.pmod("h", "outer")).cast("int"))
    pair = lambda lo, hi: F.struct(lo.cast("int").alias("lo"), hi.cast("int").alias("hi"))
    inside = F.transform(F.sequence(F.lit(0), F.col("outer") - 1), lambda lo: pair(lo, F.col("mine")))
    with_inside = F.transform(F.sequence(F.lit(0), F.col("inner") - 1), lambda hi: pair(F.col("mine"), hi))
    with_outside = F.transform(
        F.filter(F.sequence(F.lit(0), F.col("outer") - 1), lambda b: b != F.col("mine")),
        lambda b: pair(F.least("mine", b), F.col("inner") + F.greatest("mine", b)),
    )
    outside = F.concat(with_inside, with_outside)
    units = F.when(F.col("component") == F.col("main"), inside).otherwise(outside)
    copies = dealt.select("band", "key", "node", "component", F.explode(units).alias("u")).select("band", "key", "u.lo", "u.hi", "node", "component")
    return copies.join(known, "node").repartition("band", "key", "lo", "hi").sortWithinPartitions("band", "key", "lo", "hi")


def keep_one(docs: DataFrame, threshold: float = THRESHOLD, width: int = WIDTH) -> DataFrame:
    """One row of docs for each class: that with the least doc_id (of several with it, that with the
    least hash of its text; of equal rows, any one), whole. A row without a doc_id stays only if no
    numbered row is like it."""
    signed, classes = _classes(docs, threshold, width)
    doc, said, many = free_names(docs, "kept_doc", "kept_said", "kept_many")
    heads = classes.where("first <=> head").select(F.col("head.doc_id").alias(doc), F.col("head.x").alias(said))
    same = signed["doc_id"].eqNullSafe(heads[doc]) & (signed["x"] == heads[said])
    kept = cut(signed.select("doc_id", "x").join(heads, same).groupBy(doc, said).agg((F.count("*") > 1).alias(many)))
    out = docs.join(kept, docs["doc_id"].cast("long").eqNullSafe(kept[doc]) & (F.xxhash64(docs["text"]) == kept[said]))
    single = out.where(~F.col(many)).select(*docs.columns)
    if kept.where(F.col(many)).isEmpty():
        return single
    repeated = out.where(F.col(many)).dropDuplicates([doc, said]).select(*docs.columns)
    return single.unionByName(repeated)
