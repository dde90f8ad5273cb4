"""Operators against brute force on small tables, with nulls, empty tables, repeats and other columns."""

import hashlib
import random
import re
import zlib

import numpy as np
import pytest

from celldex.llm import bpe, chat, components, decontaminate, fingerprint, html_text, langid, line_dedup, near_dup, span_dedup, token_file
from celldex.llm.queries import vocabulary_path

SCHEMA = "doc_id long, text string, bands int, node string, line string"


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and repeated texts, ties, and columns whose names the operators use inside."""
    rows = [(1, "the cat sat on the mat. " * 9), (2, "the cat sat on the mat. " * 9), (3, None), (4, ""), (None, "x y z"), (5, "Émile 12 <|endoftext|> \u3000ok"), (5, "Émile 12 <|endoftext|> \u3000ok"), (6, "a" * 30000)]
    return spark.createDataFrame([(i, t, 1, "n", "l") for i, t in rows], SCHEMA)


def test_bpe_is_the_library(spark, odd):
    from tokenizers import Tokenizer

    ref = Tokenizer.from_file(vocabulary_path())
    got = bpe.encode_decode(odd, vocabulary_path(), outputs=("ids", "decoded", "n_tokens", "ids_sha256", "decoded_sha256")).collect()
    texts = [r.text or "" for r in odd.collect()]
    for r, t in zip(got, texts, strict=True):
        ids = ref.encode(t, add_special_tokens=False).ids
        back = ref.decode(ids, skip_special_tokens=False)
        assert (r.ids, r.decoded, r.n_tokens) == (ids, back, len(ids))
        assert r.ids_sha256 == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256(back.encode()).hexdigest()
    w = bpe.WordBpe(vocabulary_path())
    random.seed(3)
    for _ in range(3000):
        s = "".join(random.choice("aeiothnrsl'., \x1cÉß日👍12") for _ in range(random.randrange(40)))
        assert w.encode(s).tolist() == ref.encode(s, add_special_tokens=False).ids
    assert bpe.encode_decode(odd.limit(0), vocabulary_path()).count() == 0


def test_token_file_round_trip(spark, odd):
    from tokenizers import Tokenizer

    ref, path = Tokenizer.from_file(vocabulary_path()), token_file.scratch_file(spark)
    token_file.write_token_file(odd, vocabulary_path(), path, 2)
    rows = sorted(odd.collect(), key=lambda r: (r.doc_id is not None, r.doc_id or 0))
    got = sorted(token_file.read_token_file(spark, path).collect(), key=lambda r: r.start)
    start = 0
    for r, g in zip(rows, got, strict=True):
        ids = ref.encode(r.text or "", add_special_tokens=False).ids + [2]
        assert (g.doc_id, g.start, g.ids) == (r.doc_id, start, ids)
        start += len(ids)
    sums = {(r.doc_id, r.start): r.ids_crc32 for r in token_file.digest_token_file(spark, path).collect()}
    assert all(sums[g.doc_id, g.start] == zlib.crc32(np.array(g.ids, "<u4").tobytes()) for g in got)


def test_huffman_is_optimal_and_limited():
    import heapq

    rng = np.random.default_rng(2)
    counts = np.bincount(np.minimum(rng.zipf(1.4, 20000), 900), minlength=1000)
    lengths = token_file.code_lengths(counts, 24)
    heap, total = [int(c) for c in counts[counts > 0]], 0
    heapq.heapify(heap)
    while len(heap) > 1:
        a = heapq.heappop(heap) + heapq.heappop(heap)
        total += a
        heapq.heappush(heap, a)
    assert int((counts * lengths).sum()) == total
    short = token_file.code_lengths(counts, 10)
    assert short.max() <= 10 and np.sum(2.0 ** -short[short > 0].astype(float)) <= 1
    ids = rng.choice(np.flatnonzero(counts), 5000)
    codec = token_file.Codec(short)
    for n in (0, 1, 127, 128, 129, 5000):
        assert (codec.unpack(*codec.pack(ids[:n]), n) == ids[:n]).all()
    with pytest.raises(ValueError):
        token_file.code_lengths(counts, 3)


def test_large_blocks_and_marks():
    """A block is packed by parts, to the bits of its whole; marks at a word's end need no search for words."""
    from tokenizers import Tokenizer

    rng = np.random.default_rng(4)
    n = 2 * token_file.PACK_IDS + 77
    ids = np.minimum(rng.zipf(1.3, n), 3000)
    codec = token_file.Codec(token_file.code_lengths(np.bincount(ids)))
    bits, checkpoints = codec.pack(ids)
    said = [format(int(codec.codes[i]), f"0{codec.lengths[i]}b") for i in ids.tolist()]
    whole = "".join(said)
    assert bits == int(whole.ljust(-(-len(whole) // 32) * 32, "0"), 2).to_bytes(-(-len(whole) // 32) * 4, "big")
    places = np.concatenate([[0], np.cumsum([len(x) for x in said])])[:-1]
    assert (np.frombuffer(checkpoints, "<u4") == places[:: codec.step]).all()
    assert (codec.unpack(bits, checkpoints, n) == ids).all()

    ref, words = Tokenizer.from_file(vocabulary_path()), token_file.LibraryWords(vocabulary_path())
    texts = ["word*** it's --x-- é%% (a) ab'", "a" * 300 + "\x01\x7f~` d'l''ll", "x\x1cy\x1fz 12,5 $$ \x00"]
    assert [np.frombuffer(words.encode_bytes(t), words.dtype).tolist() for t in texts] == [ref.encode(t, add_special_tokens=False).ids for t in texts]


def test_marks_need_no_search(monkeypatch):
    class Unused:
        def findall(self, text):
            raise AssertionError(text)

    monkeypatch.setattr(bpe, "WORDS", Unused())
    assert [bpe._words_of(w) for w in ("word***", "é%%", "###", "end.'")] == [["word", "***"], ["é", "%%"], ["###"], ["end", ".'"]]


def test_language(spark, odd):
    rows = [(i, f"{w} {w[::-1]} und {w}" if i % 2 else f"{w} the {w} of", "de" if i % 2 else "en", 1) for i, w in enumerate(f"w{k}ing" for k in range(60))]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, score int")
    model = langid.fit(docs)
    got = {r.doc_id: (r.lang_pred, r.score) for r in langid.predict(docs, model).collect()}
    assert all(got[i][0] == lang and 0 <= got[i][1] <= 1 for i, _, lang, _ in rows)
    kept = langid.keep_identified(odd, model)
    assert kept.columns == odd.columns and sorted((r.doc_id or 0) for r in kept.collect()) == [0, 1, 2, 5, 5, 6]
    none = langid.fit(docs.limit(0))
    assert {r.lang_pred for r in langid.predict(docs, none).collect()} == {"und"}


def test_components(spark):
    edges = [(1, 2), (2, 3), (5, 4), (7, 8), (8, 9), (9, 7), (None, 3), (6, 6)]
    got = {r.node: r.component for r in components.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {1: 1, 2: 1, 3: 1, 4: 4, 5: 4, 7: 7, 8: 7, 9: 7}


def test_near_duplicates_lose_no_link(spark, odd):
    random.seed(8)
    words = [f"w{i}" for i in range(500)]
    base = [[random.choice(words) for _ in range(90)] for _ in range(3)]
    rows = []
    for i in range(150):
        t = list(base[i % 3])
        for _ in range(random.randrange(4)):
            t[random.randrange(len(t))] = random.choice(words)
        rows.append((i, " ".join(t)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    df, n = near_dup.document_frequencies(docs)
    idf = near_dup.idf_table(df, n)
    held = [near_dup.Weighted(t, idf, 5) for _, t in rows]
    up = list(range(150))

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for i in range(150):
        for j in range(i):
            if held[i].likeness(held[j]) >= 0.8:
                a, b = find(i), find(j)
                up[max(a, b)] = min(a, b)
    got = {r.doc_id: r.class_id for r in near_dup.near_duplicates(docs).collect()}
    assert got == {i: find(i) for i in range(150)}
    got = {(r.doc_id, r.class_id) for r in near_dup.near_duplicates(odd).collect()}
    assert got == {(1, 1), (2, 1), (3, 3), (4, 3), (None, None), (5, 5), (6, 6)}
    assert near_dup.near_duplicates(odd.limit(0)).count() == 0
    assert near_dup.keep_one(odd).columns == odd.columns


def test_line_dedup(spark, odd):
    random.seed(2)
    base = ["".join(random.choice("abc défg") for _ in range(random.randint(14, 30))) for _ in range(25)]

    def near(s):
        i, r = random.randrange(len(s)), random.random()
        return s if r < 0.3 else s[:i] + s[i + 1 :] if r < 0.5 else s[:i] + "ü" + s[i:] if r < 0.7 else s[:i] + "z" + s[i + 1 :]

    rows = [(i, None if i % 19 == 0 else "\n".join(near(random.choice(base)) for _ in range(random.randint(0, 5)))) for i in range(80)]
    lines = sorted((i, n, x) for i, t in rows for n, x in enumerate((t or "").split("\n")) if len(x) >= 16)

    def one(a, b):
        if abs(len(a) - len(b)) > 1 or a == b:
            return False
        p = next((k for k in range(min(len(a), len(b))) if a[k] != b[k]), min(len(a), len(b)))
        return a[p + 1 :] == b[p + 1 :] if len(a) == len(b) else (a[p + 1 :] == b[p:] or a[p:] == b[p + 1 :])

    want = set()
    for k, (i, n, x) in enumerate(lines):
        same = [y for y in lines[:k] if y[2] == x]
        close = [y for y in lines[:k] if one(y[2], x)]
        if same or close:
            want.add((i, n, *(same or close)[0][:2], 0 if same else 1))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert {tuple(r) for r in line_dedup.removed_lines(docs).collect()} == want
    kept = line_dedup.drop_lines(odd)
    assert kept.columns == odd.columns and kept.count() == odd.count()
    assert {r.doc_id: r.text for r in kept.collect() if r.doc_id in (1, 2, 3)} == {1: "the cat sat on the mat. " * 9, 2: "", 3: None}
    assert line_dedup.removed_lines(odd.limit(0)).count() == 0


def test_short_lines(spark):
    docs = spark.createDataFrame([(1, "Read more\nSign in\n\n  \nok"), (2, "Read more\nSign im\n\n  \nok"), (3, "A line that is long enough\nok\nok"), (4, "A line that is long enouch")], "doc_id long, text string")
    got = {tuple(r) for r in line_dedup.removed_lines(docs, exact_chars=line_dedup.ANY_LENGTH).collect()}
    assert got == {(2, 0, 1, 0, 0), (2, 4, 1, 4, 0), (3, 1, 1, 4, 0), (3, 2, 1, 4, 0), (4, 0, 3, 0, 1)}


def test_decontamination(spark, odd):
    random.seed(5)
    items = [(k, " ".join("".join(random.choice("abcdefgh") for _ in range(5)) for _ in range(20))) for k in range(20)]
    index = decontaminate.build([(k, decontaminate.normal(t)) for k, t in items])
    docs, want = [], set()
    for i in range(60):
        host = " ".join("".join(random.choice("abcdefgh") for _ in range(5)) for _ in range(80))
        if i % 3 == 0:
            k = random.randrange(20)
            s = list(items[k][1])
            for _ in range(random.randrange(int(index.edits[k]) + 1)):
                s[random.randrange(len(s))] = "z"
            host = host[:100] + " " + "".join(s) + " " + host[100:]
            want.add((i, k))
        docs.append((i, host))
    d = spark.createDataFrame(docs, "doc_id long, text string")
    b = spark.createDataFrame([*items, (99, None), (98, "short")], "item_id long, text string")
    got = decontaminate.find_leaks(d, b).collect()
    assert {(r.doc_id, r.item_id) for r in got} == want
    assert decontaminate.keep_clean(d, b).count() == 40
    assert decontaminate.find_leaks(odd, b).count() == 0 and decontaminate.keep_clean(odd, b.limit(0)).count() == odd.count()


def test_spans(spark, odd):
    p = "One two three four five six seven eight nine ten. Eleven twelve thirteen fourteen fifteen sixteen seventeen eighteen. Nineteen twenty and so on to the end of it."
    docs = spark.createDataFrame([(1, f"Start here. {p} Other end."), (2, f"Another text begins. {p}\nLast line."), (3, None)], "doc_id long, text string")
    spans = span_dedup.repeated_spans(docs)
    got = {r.doc_id: r.text for r in span_dedup.remove_spans(docs, spans).collect()}
    assert got == {1: f"Start here. {p} Other end.", 2: "Another text begins. Last line.", 3: None}
    assert span_dedup.repeated_spans(odd.limit(0)).count() == 0


def test_spans_of_long_sentences(spark):
    """Every passage of more than 50 words that an earlier text has, by brute force over windows of 51 words."""
    random.seed(8)

    def words(n):
        return ["".join(random.choice("abcdefghij") for _ in range(6)) for _ in range(n)]

    whole, inner = " ".join(words(60)) + ".", words(120)
    docs = [(1, whole), (2, whole), (3, " ".join([*words(30), *inner, *words(30)]) + "."), (4, " ".join([*words(17), *inner, *words(41)]) + ". " + " ".join(words(20)) + ".")]
    docs += [(10 + i, " ".join([*words(random.randrange(40)), *inner[i : i + 80], *words(9)])) for i in range(20)]
    spans = span_dedup.repeated_spans(spark.createDataFrame(docs, "doc_id long, text string")).collect()
    seen = set()
    for doc, text in docs:
        at = [(m.start(), m.end()) for m in re.finditer(r"\S+", text)]
        w = text.lower().split()
        windows = [tuple(w[i : i + 51]) for i in range(len(w) - 50)]
        again = {j for i, x in enumerate(windows) if x in seen for j in range(i, i + 51)}
        gone = {j for j, (a, b) in enumerate(at) if any(s.doc_id == doc and s.start_char <= a and b <= s.end_char for s in spans)}
        seen |= set(windows)
        assert gone <= again
        # the ends of a passage, up to the next end of a piece, stay
        assert len(gone) >= len(again) / 2 and (doc != 2 or gone == again == set(range(60)))


def test_pages():
    article = "<article><h1>Head &amp; more</h1><p>One <b>two</b><br>three of the and in that is it for on with a few more words.<p>Short.</article>"
    page = f"<html><head><title>T</title><script>var a='</p>';</script></head><body><nav><a href=/>Home</a></nav><div class='ad'>Buy the best of it and more now.</div>{article}<div id=comments>I said that the text is the best of all and in any case.</div><footer>&copy; me</footer>"
    assert html_text.main_text(page) == "Head & more One two three of the and in that is it for on with a few more words. Short."
    assert html_text.main_text(None) == html_text.main_text("") == ""
    assert html_text.main_text(page[: page.index("Short")] + "&am") .endswith("more words. &am")


def test_fingerprints(spark, odd):
    lex = fingerprint.lexicon(odd)
    rows = sorted(((r.doc_id, r.text or "") for r in odd.collect()), key=lambda r: (r[0] is not None, r[0] or 0))
    got = {}
    for r in fingerprint.compare_with_next(odd, lex).collect():
        got.setdefault(r.doc_id, []).append((r.n_chars, r.edited_sha256))
    want = {}
    for i, (doc, t) in enumerate(rows):
        e = fingerprint.edit(t, rows[(i + 1) % len(rows)][1])
        want.setdefault(doc, []).append((len(t), hashlib.sha256(e.encode()).hexdigest()))
    assert {k: sorted(v) for k, v in got.items()} == {k: sorted(v) for k, v in want.items()}
    assert fingerprint.compare_with_next(odd.limit(0)).count() == 0
    assert len({r.fingerprint for r in fingerprint.fingerprints(odd, lex).collect() if r.doc_id in (1, 2)}) == 1


def test_chat(spark):
    rows = [(1, 0, "user", "a </turn>\n<turn:x>"), (1, 1, "assistant", "\\</turn> \\\\<turn:b\\"), (1, 2, None, None), (2, 0, "we>rd\n é", "\n</turn>\n"), (2, 1, "assistant", "😀")]
    made = chat.format_turn_rows(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"))
    for r in made.select("conv_id", chat.read_turns(made.formatted).alias("t"), chat.read_loss_texts(made.formatted, made.loss_spans).alias("l")).collect():
        mine = [(b or "", c or "") for a, _, b, c in rows if a == r.conv_id]
        assert [tuple(x) for x in r.t] == mine and r.l == [c for b, c in mine if b == "assistant"]
    js = ['{"messages":[{"role":"human","content":"a"}]}', '{"instruction":"x","output":"y"}', "{bad", None]
    got = [r.layout for r in chat.canonical_turns_json(spark.createDataFrame([(j,) for j in js], "j string"), "j").collect()]
    assert got == ["messages", "instruction", None, None]
    with pytest.raises(ValueError):
        chat.canonical_turns(spark.createDataFrame([(1,)], "zzz int"))


def test_line_queries_count_edits_as_their_sql(spark, tmp_path):
    """DuckDB's levenshtein counts bytes: lines that differ in code points of one, two and three bytes."""
    import duckdb

    import __spark_entry__ as entry

    random.seed(16)
    stems = ["the same line of text", "une autre ligne, là"]
    odd_ones = ["", "q", "z", "é", "è", "ñ", "ó", "é", "€", "‚", "₭", "日"]
    texts = ["\n".join((s := random.choice(stems))[: (i := random.choice((2, 11, len(s))))] + random.choice(odd_ones) + s[i + random.randint(0, 1) :] for _ in range(4)) for _ in range(120)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    docs.coalesce(1).write.parquet(f"{tmp_path}/documents.parquet")
    with duckdb.connect() as db:
        db.execute(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/documents.parquet/*.parquet'")
        for name in ("line_dedup_from_16", "op10_line_dedup"):
            want = set(db.execute(entry.oracle_sql()[name]).fetchall())
            assert want and {tuple(r) for r in entry.queries()[name](spark, str(tmp_path)).collect()} == want


def test_op9_searches_a_common_beginning_once(monkeypatch):
    """A text and its edited text are cut into terms together, with the terms of each as if it were cut alone."""
    import random

    from celldex.llm import fingerprint

    whole, searched = fingerprint.terms_of, []
    monkeypatch.setattr(fingerprint, "terms_of", lambda t: searched.append(len(t)) or whole(t))
    random.seed(3)
    texts = ["".join(random.choice("aAb9  _ΣσİıßÀ́.,\n 汉٣²­") for _ in range(random.randrange(30))) for _ in range(3000)]
    for a, b in zip(texts, texts[1:], strict=False):
        assert fingerprint.both_terms(a, b) == (whole(a), whole(fingerprint.edit(a, b)))
    searched.clear()
    fingerprint.both_terms("some words " * 100, "others " * 100)
    assert sum(searched) < 1700
