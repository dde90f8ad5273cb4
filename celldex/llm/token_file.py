"""Token ids as compact binary files: length-limited canonical Huffman codes, independent blocks.

Layout: the documents, in ascending order of their number, are cut into *segments* (runs of the
order) and these into *blocks* of whole documents. A block carries the bits of its ids, a checkpoint
(bit offset) for every ``STEP`` ids, and the numbers and lengths of its documents, so it can be read
alone. One code, made from the counts of all ids of all documents, serves all blocks; it is kept as
its code lengths. A manifest gives how many ids come before each segment.

Decoding looks up the next ``max_bits`` bits in a table of symbols and lengths, for all checkpoints
of a block side by side.
"""

from __future__ import annotations

import json
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from celldex.llm.bpe import WordBpe, byte_symbols
from celldex.llm.common import CACHES, cut, doc_chunks, prepare, range_bounds, run_of, shared_dir, shuffle_partitions

#: Ids between two checkpoints, ids after which a block ends, longest code. Blocks are decoded a step of all checkpoints
#: at a time, so larger ones take fewer steps; they are packed by PACK_IDS, which stay in a core's cache.
STEP, BLOCK_IDS, MAX_BITS, PACK_IDS = 128, 1 << 18, 20, 1 << 15
#: Ids while they are sorted.
_IDS = np.dtype("<u2")


# ---------------------------------------------------------------- codes


def code_lengths(counts: np.ndarray, max_bits: int = MAX_BITS) -> np.ndarray:
    """Optimal code lengths of at most max_bits for the symbols that occur (0: does not occur).

    The coin method: at each bit level the symbols' weights are merged with the pairs formed one
    level below; the cheapest 2n - 2 items of the last level say how often each symbol was taken.
    """
    used = np.flatnonzero(counts)
    out = np.zeros(len(counts), np.uint8)
    n = len(used)
    if n == 0:
        return out
    if n == 1:
        out[used] = 1
        return out
    if n > 1 << max_bits:
        raise ValueError(f"{n} symbols need codes of more than {max_bits} bits")
    order = used[np.argsort(counts[used], kind="stable")]
    weight = counts[order].astype(np.float64)
    from_leaf = []  # for each level, from the lowest: is the item in sorted place i a symbol?
    items = weight
    from_leaf.append(np.ones(n, bool))
    for _ in range(max_bits - 1):
        pairs = items[: len(items) // 2 * 2].reshape(-1, 2).sum(axis=1)
        both = np.concatenate([weight, pairs])
        at = np.argsort(both, kind="stable")
        items = both[at]
        from_leaf.append(at < n)
    taken = np.zeros(n, np.int64)
    take = 2 * n - 2
    for leaf in reversed(from_leaf):
        leaves = int(leaf[:take].sum())
        taken[:leaves] += 1
        take = 2 * (take - leaves)
    out[order] = taken
    return out


def canonical_codes(lengths: np.ndarray) -> np.ndarray:
    """Codes in order of (length, symbol), each the next number at its length."""
    codes = np.zeros(len(lengths), np.uint64)
    code, last = 0, 0
    used = np.flatnonzero(lengths)
    for s in used[np.lexsort((used, lengths[used]))].tolist():
        code <<= int(lengths[s]) - last
        last = int(lengths[s])
        codes[s] = code
        code += 1
    return codes


class Codec:
    """Packs and unpacks arrays of ids; made of the code lengths alone."""

    def __init__(self, lengths: np.ndarray, step: int = STEP):
        self.lengths, self.step = np.asarray(lengths, np.uint8), step
        self.codes = canonical_codes(self.lengths)
        self.top = max(1, int(self.lengths.max(initial=1)))
        self._sizes, self._table = self.lengths.astype(np.int64), None

    def table(self) -> np.ndarray:
        """For the next ``top`` bits: which symbol begins here, times 32, plus its length."""
        if self._table is None:
            used = np.flatnonzero(self.lengths)
            used = used[np.lexsort((used, self.lengths[used]))]
            span = np.int64(1) << (self.top - self.lengths[used].astype(np.int64))
            fill = (1 << self.top) - int(span.sum())
            self._table = np.concatenate([np.repeat(used << 5 | self.lengths[used], span), np.ones(fill, np.int64)]).astype(np.uint32)
        return self._table

    def pack(self, ids: np.ndarray) -> tuple[bytes, bytes]:
        """The bits, and the checkpoints as little-endian unsigned 32-bit bit offsets."""
        if not len(ids):
            return b"", b""
        bits, checkpoints, begin = np.zeros(len(ids) * self.top // 32 + 2), [], 0
        whole = PACK_IDS // self.step * self.step or self.step
        for lo in range(0, len(ids), whole):
            some = ids[lo : lo + whole]
            size = self._sizes[some]
            if not size.all():
                raise ValueError("an id has no code")
            end = np.cumsum(size)
            end += begin
            start = end - size
            begin = int(end[-1])
            checkpoints.append(start[:: self.step])
            both = self.codes[some] << (64 - (start & 31) - size).view(np.uint64)
            word = start >> 5
            first = int(word[0])
            word -= first
            n = int(word[-1]) + 1
            # a word holds disjoint bits of its ids, so sums are exact and below 2^32
            bits[first : first + n] += np.bincount(word, both >> np.uint64(32), n)
            bits[first + 1 : first + n + 1] += np.bincount(word, both & np.uint64(0xFFFFFFFF), n)
        if begin >= 1 << 32:
            raise ValueError("a block of 2^32 bits or more")
        return bits[: begin + 31 >> 5].astype(">u4").tobytes(), np.concatenate(checkpoints).astype("<u4").tobytes()

    def unpack(self, bits: bytes, checkpoints: bytes, n: int) -> np.ndarray:
        if not n:
            return np.zeros(0, np.uint32)
        table = self.table()
        words = np.concatenate([np.frombuffer(bits, ">u4").astype(np.uint64), np.zeros(2, np.uint64)])
        pairs = (words[:-1] << np.uint64(32) | words[1:]).view(np.int64)
        pos = np.frombuffer(checkpoints, "<u4").astype(np.int64)
        lanes = len(pos)
        out = np.zeros((self.step, lanes), np.uint32)
        down, mask = 64 - self.top, (1 << self.top) - 1
        last = n - (lanes - 1) * self.step
        for i in range(min(self.step, n)):
            if i == last:
                pos = pos[:-1]  # the last lane is shorter
            met = table[pairs[pos >> 5] >> (down - (pos & 31)) & mask]
            out[i, : len(pos)] = met
            pos = pos + (met & 31)
        out >>= 5
        return out.T.reshape(-1)[:n] if last == self.step else np.concatenate([out[:, :-1].T.reshape(-1), out[:last, -1]])


# ---------------------------------------------------------------- encoding with the library


class LibraryWords(WordBpe):
    """The same text handling, each distinct word encoded by the tokenizers library."""

    max_known = 300_000

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        super().__init__(path)
        # the library does the merging, so the tables for it need not be kept
        for unused in ("automaton", "by_symbols", "merge_of", "parts", "rank", "symbols", "sizes", "decimal", "_pairs", "_shorter"):
            delattr(self, unused)
        self.model = Tokenizer.from_file(path).model
        self.alphabet = byte_symbols()

    def _spelled(self, word: str) -> str:
        """A word in the vocabulary's characters, one for each byte; most of ASCII stand for themselves."""
        if word.isascii() and word.isprintable():
            return word
        return "".join([self.alphabet[b] for b in word.encode("utf-8", "replace")])

    def encode_word(self, word: str) -> bytes:
        got = self.known.get(word) or self.older.get(word)
        if got is None:
            got = b"".join([self.raw[t.id] for t in self.model.tokenize(self._spelled(word))])
        self.known[word] = got
        return got


_KNOWN: dict[str, LibraryWords] = {}
CACHES["token_file"] = _KNOWN


def _library(path: str) -> LibraryWords:
    if path not in _KNOWN:
        _KNOWN[path] = LibraryWords(path)
    return _KNOWN[path]


_CODECS: dict[str, Codec] = {}


def _codec(key: str, lengths: bytes) -> Codec:
    if key not in _CODECS:
        _CODECS.clear()
        _CODECS[key] = Codec(np.frombuffer(lengths, np.uint8))
    return _CODECS[key]


def encode_ids(docs: DataFrame, path: str, end_id: int | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n, ids (little-endian unsigned 16-bit): one row per row of docs."""
    prepare(docs.sparkSession)
    src = docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].alias("text"))

    def run(batches):
        tok = _library(path)
        tail = b"" if end_id is None else tok.raw[end_id]
        for (keys,), texts in doc_chunks(batches, keep="token_file"):
            raw = [r + tail for r in map(tok.encode_bytes, texts)]
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array(keys, pa.int64()),
                    pa.array([len(r) // tok.dtype.itemsize for r in raw], pa.int64()),
                    pa.array(raw if tok.dtype == _IDS else [np.frombuffer(r, tok.dtype).astype(_IDS).tobytes() for r in raw], pa.binary()),
                ],
                names=["doc_id", "n", "ids"],
            )

    return src.mapInArrow(run, "doc_id long, n long, ids binary")


def _plain(squeezed: bytes, n: int) -> np.ndarray:
    return np.frombuffer(zstandard.ZstdDecompressor().decompress(squeezed, max_output_size=max(1, 2 * n)), _IDS)


# ---------------------------------------------------------------- files


def write_token_file(docs: DataFrame, tokenizer_path: str, out: str, end_id: int | None = None, max_bits: int = MAX_BITS) -> None:
    """Encode every text and write blocks, codebook and manifest under the folder ``out``.

    Documents stand in ascending order of doc_id (null first; rows with equal numbers in any order).
    Null texts count as empty; an empty table gives a file without blocks. Each text is encoded
    once; one shuffle brings the ids into order.
    """
    spark = docs.sparkSession
    size = len(_library(tokenizer_path).raw)
    if size > 1 << 16:
        raise ValueError("ids are kept in 16 bits while they are sorted; the vocabulary is larger")
    parts = shuffle_partitions(spark)
    bounds = range_bounds(docs, "doc_id", parts)
    ids = encode_ids(docs, tokenizer_path, end_id)
    ordered = (
        ids.withColumn("segment", run_of(F.col("doc_id"), bounds))
        .repartitionById(len(bounds) + 1, F.col("segment"))
        .sortWithinPartitions("segment", "doc_id")
    )
    spans = cut(ordered.mapInArrow(_join_spans, "segment int, doc_ids binary, sizes binary, n long, ids binary"))

    counts = np.zeros(size, np.int64)
    counted = spans.select("n", "ids").mapInArrow(_count_ids(size), "id int, n long").groupBy("id").agg(F.sum("n").alias("n"))
    for row in counted.collect():  # at most as many rows as the vocabulary has ids
        counts[row["id"]] = row["n"]
    lengths = code_lengths(counts, max_bits)
    key, packed = uuid.uuid4().hex, lengths.tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = _codec(key, packed)
        before, segment = 0, None
        for batch in batches:
            for r in batch.to_pylist():
                if r["segment"] != segment:
                    segment, before = r["segment"], 0
                bits, checkpoints = codec.pack(_plain(r["ids"], r["n"]))
                yield pa.RecordBatch.from_pylist([{"segment": segment, "start": before, "n": r["n"], "doc_ids": r["doc_ids"], "sizes": r["sizes"], "bits": bits, "checkpoints": checkpoints}], schema=_BLOCK)
                before += r["n"]

    spans.mapInArrow(run, "segment int, start long, n long, doc_ids binary, sizes binary, bits binary, checkpoints binary").write.option("compression", "uncompressed").parquet(f"{out}/blocks")
    totals = spans.groupBy("segment").agg(F.sum("n").alias("n"))
    manifest, before = [], 0
    for row in sorted(totals.collect(), key=lambda r: r["segment"]):  # one row for each segment
        manifest.append((row["segment"], before))
        before += row["n"]
    head = {"version": 1, "step": STEP, "ids": before, "manifest": manifest}
    spark.createDataFrame([(json.dumps(head), bytearray(packed))], "head string, lengths binary").coalesce(1).write.parquet(f"{out}/head")


_BLOCK = pa.schema([("segment", pa.int32()), ("start", pa.int64()), ("n", pa.int64()), ("doc_ids", pa.binary()), ("sizes", pa.binary()), ("bits", pa.binary()), ("checkpoints", pa.binary())])

#: Stands for a null document number inside a block.
NULL_ID = -(1 << 63)


def _join_spans(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Runs of whole documents of a segment, of about BLOCK_IDS ids each."""
    squeeze = zstandard.ZstdCompressor(level=1)
    segment, keys, sizes, ids, size = None, [], [], [], 0

    def span() -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays(
            [pa.array([segment], pa.int32()), pa.array([np.array(keys, "<i8").tobytes()]), pa.array([np.array(sizes, "<i8").tobytes()]), pa.array([size], pa.int64()), pa.array([squeeze.compress(b"".join(ids))])],
            names=["segment", "doc_ids", "sizes", "n", "ids"],
        )

    for cols in (batch.slice(lo, 512).to_pydict() for batch in batches for lo in range(0, batch.num_rows, 512)):
        for doc, n, raw, seg in zip(cols["doc_id"], cols["n"], cols["ids"], cols["segment"], strict=True):
            if keys and (seg != segment or size + n > BLOCK_IDS):
                yield span()
                keys, sizes, ids, size = [], [], [], 0
            segment = seg
            keys.append(NULL_ID if doc is None else doc)
            sizes.append(n)
            ids.append(raw)
            size += n
    if keys:
        yield span()


def _count_ids(size: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(size, np.int64)
        for batch in batches:
            for n, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                counts += np.bincount(_plain(raw, n), minlength=size)
        used = np.flatnonzero(counts)
        yield pa.RecordBatch.from_arrays([pa.array(used.astype(np.int32)), pa.array(counts[used])], names=["id", "n"])

    return run


def _read_blocks(spark: SparkSession, path: str, emit, schema: str) -> DataFrame:
    """emit(before, doc_ids, sizes, ids) gives a batch for each block."""
    prepare(spark)
    row = spark.read.parquet(f"{path}/head").first()
    head, lengths = json.loads(row["head"]), bytes(row["lengths"])
    base, key = dict(map(tuple, head["manifest"])), uuid.uuid4().hex

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = _codec(key, lengths)
        for batch in batches:
            for r in batch.to_pylist():
                sizes = np.frombuffer(r["sizes"], "<i8")
                ids = codec.unpack(r["bits"], r["checkpoints"], r["n"])
                docs = np.frombuffer(r["doc_ids"], "<i8")
                yield emit(base[r["segment"]] + r["start"], pa.array(docs, mask=docs == NULL_ID), sizes, ids)

    return spark.read.parquet(f"{path}/blocks").mapInArrow(run, schema)


def read_token_file(spark: SparkSession, path: str) -> DataFrame:
    """doc_id, start (ids of all documents before it), ids: each block is decoded on its own."""

    def emit(before, docs, sizes, ids):
        ends = np.concatenate([[0], np.cumsum(sizes)])
        lists = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(ids.astype(np.int32)))
        return pa.RecordBatch.from_arrays([docs, pa.array(before + ends[:-1]), lists], names=["doc_id", "start", "ids"])

    return _read_blocks(spark, path, emit, "doc_id long, start long, ids array<int>")


def digest_token_file(spark: SparkSession, path: str) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of what the file holds (as read_token_file, without the lists)."""

    def emit(before, docs, sizes, ids):
        ends = np.concatenate([[0], np.cumsum(sizes)])
        flat = memoryview(ids.astype("<u4").tobytes())
        crc = [zlib.crc32(flat[4 * lo : 4 * hi]) for lo, hi in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True)]
        return pa.RecordBatch.from_arrays([docs, pa.array(before + ends[:-1]), pa.array(sizes), pa.array(crc, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    return _read_blocks(spark, path, emit, "doc_id long, start long, n_tokens long, ids_crc32 long")


def scratch_file(spark: SparkSession) -> str:
    """A new folder name in the folder that all executors share."""
    return f"{shared_dir(spark)}/token-file-{uuid.uuid4().hex}"
