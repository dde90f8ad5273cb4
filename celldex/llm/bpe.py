"""Exact byte-pair encoding by backtracking over longest matches, and table decoding.

A word is read as symbols; an Aho-Corasick automaton over the vocabulary reports, in one pass,
the longest token that begins at each position. The encoder appends that token if it is
*compatible* with the one before it, otherwise it tries the next shorter token at this position
and, when there is none left, takes back the last token. Two tokens are compatible if applying the
merge rules to their joint text leaves the boundary between them. A position from which no
continuation was found is marked, so that every position is given up at most once: the work is
linear in the word.

The text handling is that of the word-end vocabulary file: special strings are cut out first, the
rest is brought to NFC and lower case, split into words, numbers and marks, and each of these is
encoded on its own with an end mark at its last byte. Where that handling and the library's differ on
a code point (their Unicode tables differ), the library's own is used.
"""

from __future__ import annotations

import hashlib
import json
import re
import string
import unicodedata
from collections.abc import Iterable, Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from celldex.llm.common import CACHES, doc_chunks, prepare

#: Symbols are bytes, as characters below 256; one that ends a word is moved up by this much.
END = 0x100
END_MARK = "</w>"

#: The pattern of the vocabulary file, with its white space class written out.
SPACE = r"\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
WORDS = regex.compile(rf"'s|'t|'re|'ve|'m|'ll|'d|\p{{L}}+|\p{{N}}|[^{SPACE}\p{{L}}\p{{N}}]+")
#: All but the ranges of code points on whose class, case and composition Python's and the library's
#: Unicode tables agree (they are of different years). Texts with any other code point take the library's own path.
ODD = re.compile(
    "[^\x00-\u0557\u058d-\u07fc\u0900-\u09fd\u0a00-\u0c3b\u0e01-\u0eb9\u0ebb-\u1714\u1716-\u1abe\u1ad0-\u1c88\u1c90-\u1df5"
    "\u1e00-\u208e\u20a0-\ua7ca\uab70-\ud7ff\ue000-\uffff\U0001f000-\U0002b739]"
)
#: Separators that str.split() takes for white space and the pattern does not.
ODD_SPACE = "\x1c\x1d\x1e\x1f"


def byte_symbols() -> list[str]:
    """The printable character that stands for each byte in byte-level vocabularies."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    out, extra = [""] * 256, 256
    for b in range(256):
        if b in plain:
            out[b] = chr(b)
        else:
            out[b] = chr(extra)
            extra += 1
    return out


_BYTE_OF = {c: b for b, c in enumerate(byte_symbols())}


def _lowered(text: str) -> str:
    if not text.isascii():
        # per-character lower case has no special final sigma
        text = unicodedata.normalize("NFC", text).replace("Σ", "σ")
    return text.lower()


def _words_of(run: str) -> list[str]:
    """The words, numbers and marks of a lowered text without white space."""
    core = run.rstrip(string.punctuation)
    if not core or core.isalpha():  # a word, marks, or a word and the marks that follow it
        return [x for x in (core, run[len(core) :]) if x]
    return WORDS.findall(run)


class WordBpe:
    """Encoder and decoder for one vocabulary file; holds caches, so one for each process."""

    #: Distinct words and runs between white space in each of the two generations it remembers.
    max_known = 150_000

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.path, self._library = path, None
        vocab: dict[str, int] = spec["model"]["vocab"]
        self.special = {x["content"]: x["id"] for x in spec["added_tokens"]}
        size = max([*vocab.values(), *self.special.values()]) + 1
        self.dtype = np.dtype("<u2" if size <= 1 << 16 else "<u4")
        names = [""] * size
        for name, i in (*vocab.items(), *self.special.items()):
            names[i] = name
        byte_of = {c: chr(b) for b, c in enumerate(byte_symbols())}
        self.symbols = [self._symbols(n, byte_of) for n in names]
        self.sizes = [len(s) for s in self.symbols]
        # rank: when a token comes to be; base symbols are there from the start
        self.rank = [-1] * size
        self.parts: list[tuple[int, int] | None] = [None] * size
        self.merge_of: dict[tuple[int, int], int] = {}
        for r, (a, b) in enumerate(spec["model"]["merges"]):
            pair, made = (vocab[a], vocab[b]), vocab[a + b]
            if pair not in self.merge_of:
                self.merge_of[pair] = r
                if self.parts[made] is None:
                    self.parts[made], self.rank[made] = pair, r
        self._pairs: dict[tuple[int, int], bool] = {}
        self._shorter: dict[int, int] = {}
        self.by_symbols: dict[str, int] = {}
        self.automaton = ahocorasick.Automaton()
        for name, i in sorted(vocab.items(), key=lambda x: self.rank[x[1]]):
            if self._reachable(i):
                self.by_symbols[self.symbols[i]] = i
                self.automaton.add_word(self.symbols[i], i)
        self.automaton.make_automaton()
        self.known: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}
        self.raw = [np.array([i], self.dtype).tobytes() for i in range(size)]
        self.cut = re.compile("(" + "|".join(map(re.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        # decoding: text of token i is blob[offsets[i]:offsets[i + 1]], with a separating space
        raw = [n.encode() + b" " for n in names]
        self.offsets = np.concatenate([[0], np.cumsum([len(x) for x in raw])]).astype(np.int64)
        self.blob = np.frombuffer(b"".join(raw), np.uint8)
        self.decimal = [b"%d" % i for i in range(size)]

    @staticmethod
    def _symbols(name: str, byte_of: dict[str, str]) -> str:
        ends = name.endswith(END_MARK) and len(name) > len(END_MARK)
        body = "".join(byte_of.get(c, c) for c in (name[: -len(END_MARK)] if ends else name))
        return body[:-1] + chr(ord(body[-1]) + END) if ends else body

    def _reachable(self, token: int) -> bool:
        """Do the merge rules make this token from its own symbols?"""
        if self.parts[token] is None:
            return True
        a, b = self.parts[token]
        known = self.by_symbols
        if known.get(self.symbols[a]) != a or known.get(self.symbols[b]) != b:
            return False
        return self._boundary_holds(a, b, self.rank[token])

    def _boundary_holds(self, a: int, b: int, before: int | None = None) -> bool:
        """Does no rule join across a|b, while a and b build up (with before: ahead of that rank)?

        The rule (x, y) fires if x is a right-hand part of a, y a left-hand part of b, both exist at
        one time, and its rank comes before the ranks at which x and y are used up. Among equal
        ranks the leftmost pair goes first.
        """
        ever = 1 << 60
        top = ever if before is None else before
        x, x_used = a, top
        while True:
            y, y_used = b, top
            while True:
                r = self.merge_of.get((x, y))
                if r is not None and r < top and r < x_used and r <= y_used and self.rank[x] < y_used and self.rank[y] < x_used:
                    return False
                if self.parts[y] is None:
                    break
                y, y_used = self.parts[y][0], self.rank[y]
            if self.parts[x] is None:
                return True
            x, x_used = self.parts[x][1], self.rank[x]

    def compatible(self, a: int, b: int) -> bool:
        known = self._pairs.get((a, b))
        if known is None:
            if len(self._pairs) > 2_000_000:
                self._pairs.clear()
            known = self._pairs[a, b] = self._boundary_holds(a, b)
        return known

    def shorter(self, token: int) -> int:
        """The longest token that is a proper prefix of this one, or -1."""
        known = self._shorter.get(token)
        if known is None:
            s = self.symbols[token]
            known = next((self.by_symbols[s[:n]] for n in range(len(s) - 1, 0, -1) if s[:n] in self.by_symbols), -1)
            self._shorter[token] = known
        return known

    def encode_symbols(self, s: str) -> list[int]:
        n = len(s)
        longest = [-1] * n
        sizes = self.sizes
        for end, token in self.automaton.iter(s):  # by rising end, so the longest comes last
            longest[end + 1 - sizes[token]] = token
        out: list[int] = []
        dead = bytearray(n + 1)
        pos, token = 0, longest[0]
        compatible = self.compatible
        while pos < n:
            if token < 0:  # nothing fits here: give this position up and take back the last token
                dead[pos] = 1
                last = out.pop()
                pos -= sizes[last]
                token = self.shorter(last)
                continue
            end = pos + sizes[token]
            if dead[end] or (out and not compatible(out[-1], token)):
                token = self.shorter(token)
                continue
            out.append(token)
            pos = end
            if pos < n:
                token = longest[pos]
        return out

    def encode_word(self, word: str) -> bytes:
        got = self.known.get(word) or self.older.get(word)
        if got is None:
            s = word.encode("utf-8", "replace").decode("latin-1")
            raw = self.raw
            got = b"".join([raw[i] for i in self.encode_symbols(s[:-1] + chr(ord(s[-1]) + END))])
        self.known[word] = got
        return got

    def encode_bytes(self, text: str) -> bytes:
        """The ids of a text as little-endian unsigned integers of self.dtype."""
        if self.cut is not None and any(x in text for x in self.special):
            return b"".join(
                np.array([self.special[p]], self.dtype).tobytes() if p in self.special else self._plain(p)
                for p in self.cut.split(text)
            )
        return self._plain(text)

    def _plain(self, text: str) -> bytes:
        if not text.isascii() and ODD.search(text):
            return b"".join(map(self.encode_piece, self.library_pieces(text)))
        text = _lowered(text)
        if any(c in text for c in ODD_SPACE):
            return b"".join(map(self.encode_word, WORDS.findall(text)))
        runs = text.split()
        parts = list(map(self.known.get, runs))
        if None in parts:
            if len(self.known) > self.max_known:
                self.older, self.known = self.known, {}
            at = -1
            for _ in range(parts.count(None)):
                at = parts.index(None, at + 1)
                parts[at] = self._run(runs[at])
        return b"".join(parts)

    def _run(self, run: str) -> bytes:
        """The ids of text without white space, remembered."""
        if run.isalpha():
            return self.encode_word(run)
        got = self.known.get(run) or self.older.get(run)
        if got is None:
            got = b"".join(map(self.encode_word, _words_of(run)))
        self.known[run] = got
        return got

    def library_pieces(self, text: str) -> list[str]:
        """The library's own normal form and split of a text, as byte-level strings."""
        if self._library is None:
            from tokenizers import Tokenizer

            whole = Tokenizer.from_file(self.path)
            self._library = whole.normalizer, whole.pre_tokenizer
        normalizer, splitter = self._library
        return [piece for piece, _ in splitter.pre_tokenize_str(normalizer.normalize_str(text))]

    def encode_piece(self, piece: str) -> bytes:
        return self.encode_word(bytes(map(_BYTE_OF.__getitem__, piece)).decode("utf-8", "replace"))

    def encode(self, text: str) -> np.ndarray:
        return np.frombuffer(self.encode_bytes(text), self.dtype)

    def decode_many(self, ids: np.ndarray, counts: np.ndarray) -> Iterator[bytes]:
        """The UTF-8 text of each run of counts[i] ids: token texts joined by one space."""
        starts = self.offsets[ids]
        sizes = self.offsets[ids.astype(np.int64) + 1] - starts
        ends = np.cumsum(sizes)
        total = int(ends[-1]) if len(ends) else 0
        flat = self.blob[np.arange(total) + np.repeat(starts - (ends - sizes), sizes)].tobytes()
        cuts = np.concatenate([[0], ends])[np.concatenate([[0], np.cumsum(counts)])]
        for lo, hi in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
            yield flat[lo : max(lo, hi - 1)]

    def decode(self, ids: Iterable[int]) -> str:
        got = np.asarray(list(ids), np.int64)
        return next(self.decode_many(got, np.array([len(got)]))).decode("utf-8", "replace")


_KNOWN: dict[str, WordBpe] = {}
CACHES["bpe"] = _KNOWN


def tokenizer(path: str) -> WordBpe:
    """The encoder of this process for a vocabulary file."""
    if path not in _KNOWN:
        _KNOWN[path] = WordBpe(path)
    return _KNOWN[path]


OUTPUTS = {
    "ids": T.ArrayType(T.IntegerType()),
    "decoded": T.StringType(),
    "n_tokens": T.LongType(),
    "ids_sha256": T.StringType(),
    "decoded_sha256": T.StringType(),
}


def encode_decode(
    docs: DataFrame,
    path: str,
    id_col: str = "doc_id",
    text_col: str = "text",
    outputs: tuple[str, ...] = ("ids", "decoded"),
) -> DataFrame:
    """Encode every text, and decode its ids again, in one pass without a shuffle.

    outputs: any of ``ids``, ``decoded``, ``n_tokens``, ``ids_sha256``, ``decoded_sha256``.
    Null texts count as empty (no ids); repeated rows give repeated rows; rows with a null id stay;
    other columns of docs are not read. An empty table gives an empty table.
    """
    prepare(docs.sparkSession)
    src = docs.select(docs[id_col].alias("doc_id"), docs[text_col].alias("text"))
    schema = T.StructType([src.schema["doc_id"], *(T.StructField(o, OUTPUTS[o]) for o in outputs)])
    arrow = pa.schema([("doc_id", _arrow_type(src.schema["doc_id"].dataType)), *((o, _arrow_type(OUTPUTS[o])) for o in outputs)])
    need_text = any(o.startswith("decoded") for o in outputs)

    def run(batches):
        tok = tokenizer(path)
        for (keys,), texts in doc_chunks(batches, keep="bpe"):
            raw = [tok.encode_bytes(t) for t in texts]
            counts = np.array([len(r) for r in raw], np.int64) // tok.dtype.itemsize
            flat = np.frombuffer(b"".join(raw), tok.dtype)
            cols = {"n_tokens": counts}
            if "ids" in outputs:
                cols["ids"] = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(counts)]), pa.int32()), pa.array(flat.astype(np.int32)))
            if "ids_sha256" in outputs:
                said, at, dec = [], 0, tok.decimal
                listed = flat.tolist()
                for n in counts.tolist():
                    said.append(hashlib.sha256(b" ".join([dec[i] for i in listed[at : at + n]])).hexdigest())
                    at += n
                cols["ids_sha256"] = said
            if need_text:
                back = list(tok.decode_many(flat, counts))
                cols["decoded"] = [x.decode("utf-8", "replace") for x in back] if "decoded" in outputs else None
                cols["decoded_sha256"] = [hashlib.sha256(x).hexdigest() for x in back]
            yield pa.RecordBatch.from_arrays([pa.array(keys, arrow.types[0]), *(cols[o] if isinstance(cols[o], pa.Array) else pa.array(cols[o], arrow.field(o).type) for o in outputs)], schema=arrow)

    return src.mapInArrow(run, schema)


def _arrow_type(t: T.DataType) -> pa.DataType:
    from pyspark.sql.pandas.types import to_arrow_type

    return to_arrow_type(t)
