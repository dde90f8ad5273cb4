"""Operators and pipeline stages against brute force and on the edge cases that their docstrings define."""

import math
import random
import unicodedata
from collections import Counter, defaultdict

import numpy as np
import pytest

import corpus_pipeline
from celldex.llm import bpe, decontaminate, fingerprint, html_text, langid, line_dedup, near_dup, queries, span_dedup
from celldex.llm.queries import vocabulary_path

SF = "/root/testdata/sf0.001"
#: Columns with the names that operators use inside.
ODD = "doc_id long, text string, lang string, source string, n_chars long, h1 long, node string, line string, salt int, x int, band int, span_gone int, kept_doc int, line_gone int"


@pytest.fixture(scope="module")
def odd(spark):
    long = " ".join(random.Random(1).choice(("the", "of", "and", "a", "word", "text", "lines")) + str(i % 977) for i in range(60_000))
    texts = [(1, "the cat sat on the mat and it was there. " * 4), (2, "the cat sat on the mat and it was there. " * 4), (3, None), (4, ""), (None, "x y z w v u"), (5, "Émile and the 12 others are ok"), (5, "Émile and the 12 others are ok"), (6, long), (7, "12 34 !!"), (5, "another text under the same number as before")]
    return spark.createDataFrame([(i, t, "en", "s", len(t or ""), 1, "n", "l", 2, 3, 4, 5, 6, 7) for i, t in texts], ODD)


def rows_of(df):
    return Counter((r.doc_id, r.text) for r in df.select("doc_id", "text").collect())


# ---------------------------------------------------------------- pages


STOP = "it is the text of all that was in this for one and by that they would have more of it than there can be"


def page(rng, marked):
    """(html, text) of a page made of blocks whose labels are known, without any known class or element."""
    kept, out = [], ["<html><head><title>t</title><style>p{}</style></head><body>"]
    links = lambda n: "<div class=zq7>" + " ".join(f'<a href="/{i}">Go to {i} now</a>' for i in range(n)) + "</div>"
    out.append(links(rng.randrange(3, 9)))
    body = []
    for _ in range(rng.randrange(2, 6)):
        if rng.random() < 0.5:
            t = f"Head {rng.randrange(99)}"
            body.append(f"<h2>{t}</h2>")
            kept.append(t)
        t = " ".join(rng.sample(STOP.split(), 18)) + f" {rng.randrange(10**6)}"
        body.append(f"<div><b>{t[:20]}</b>{t[20:]}</div>")
        kept.append(t)
        if rng.random() < 0.4:
            t = f"Short {rng.randrange(99)} &amp; <i>so</i>."
            body.append(f"<p>{t}</p>")
            kept.append(t.replace("&amp;", "&").replace("<i>", "").replace("</i>", ""))
    body.append("<script>var a = '<p>" + STOP + "</p>';</script><form>" + STOP + "<input name=a></form>")
    out.append(f"<article>{''.join(body)}</article>" if marked else f"<div class=x9>{''.join(body)}</div>")
    out += [links(6), "<div class=x8>&copy; 2024 All of it</div></body></html>"]
    return "".join(out), " ".join(" ".join(kept).split())


def test_pages_by_blocks(spark):
    rng = random.Random(5)
    made = [page(rng, i % 2 == 0) for i in range(60)]
    rows = [(i, f"u{i}", h, "a", 1) for i, (h, _) in enumerate(made)] + [(90, None, None, "b", 2), (91, "u", "", "c", 3), (0, "u0", made[0][0], "a", 1), (None, "n", "plain words only", "d", 4)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, text string, n_chars int")
    got = Counter((r.page_id, r.url, r.text, r.n_chars) for r in html_text.extract(pages).collect())
    want = Counter((i, f"u{i}", t, len(t)) for i, (_, t) in enumerate(made)) + Counter([(90, None, "", 0), (91, "u", "", 0), (0, "u0", made[0][1], len(made[0][1])), (None, "n", "plain words only", 16)])
    assert got == want
    rules = {r.rule for r in html_text.rule_counts(pages).collect()}
    assert {"links", "text", "neighbours", "rights"} <= rules
    assert html_text.extract(pages.limit(0)).count() == 0 and html_text.rule_counts(pages.limit(0)).count() == 0


def test_cards_do_not_win_the_vote():
    text = " ".join([STOP] * 4)
    html = f"<body><div><p>{text}</p><p>The end.</p></div><article><a href=a>Latest of the stories</a></article><article><a href=b>More of them for all of you</a></article></body>"
    assert html_text.main_text(html) == f"{text} The end."
    found = html_text.blocks(f"<article><p>{STOP}</p></article><div>{STOP[:50]}</div>")
    assert [r for _, r in html_text.decide(found)] == ["text", "outside"]


def test_page_rules_on_the_table(spark):
    got = {r.rule: r.n_blocks for r in html_text.rule_counts(spark.read.parquet(f"{SF}/pages.parquet")).collect()}
    assert got["text"] > 0 and got["links"] > 0 and got["neighbours"] > 0 and "outside" not in got


# ---------------------------------------------------------------- decontamination


def least_edits(item, text):
    """Edits between item and the part of text nearest to it."""
    t = np.array([ord(c) for c in text])
    row = np.zeros(len(t) + 1, int)
    ramp = np.arange(len(t) + 1)
    for i, c in enumerate(item, 1):
        new = np.empty_like(row)
        new[0] = i
        new[1:] = np.minimum(row[:-1] + (t != ord(c)), row[1:] + 1)
        row = np.minimum.accumulate(new - ramp) + ramp
    return int(row.min())


def test_decontamination_by_alignment(spark):
    rng = random.Random(11)
    word = lambda: "".join(rng.choice("abcdef") for _ in range(rng.randrange(2, 7)))
    items = [(k, " ".join(word() for _ in range(rng.randrange(8, 30)))) for k in range(12)]
    items += [(50, "two words"), (51, "ab"), (52, "Two  Words"), (None, "a null item that is long enough"), (53, None), (54, "")]
    docs = []
    for i in range(60):
        host = [word() for _ in range(60)]
        t = list(items[rng.randrange(12)][1])
        for _ in range(rng.randrange(len(t) // 6 + 1)):
            at, kind = rng.randrange(len(t)), rng.random()
            t[at : at + 1] = [] if kind < 0.3 else ["z"] if kind < 0.7 else [t[at], "y"]
        docs.append((i, f"{' '.join(host[:30])}\n{''.join(t).upper()}  {' '.join(host[30:])}"))
    docs += [(70, "It is (two words) here."), (71, "two wordsmith"), (72, None), (73, ""), (70, "two words"), (74, "x" * 200_000 + " " + items[0][1]), (75, "ab, or not")]
    d = spark.createDataFrame([(*r, "q", 1) for r in docs], "doc_id long, text string, item_id string, edits int")
    b = spark.createDataFrame([(*r, 9) for r in items], "item_id long, text string, doc_id int")
    want = Counter()
    normal = [(k, decontaminate.normal(t)) for k, t in items if t]
    for i, text in docs:
        n = decontaminate.normal(text or "")
        for k, t in normal:
            if len(t) >= decontaminate.MIN_ITEM:
                k_most = min(int(decontaminate.RATE * len(t)), max((len(t) - 8) // 10, 0))
                e = least_edits(t, n[-2000:])
                if e <= k_most:
                    want[i, k, e] += 1
            else:
                at = [p for p in range(len(n)) if n.startswith(t, p)]
                if any(not n[p - 1 : p].isalnum() and not n[p + len(t) : p + len(t) + 1].isalnum() for p in at):
                    want[i, k, 0] += 1
    found = decontaminate.find_leaks(d, b)
    assert Counter((r.doc_id, r.item_id, r.edits) for r in found.collect()) == want
    several = decontaminate.find_leaks(d, b, pass_chars=200)
    assert Counter((r.doc_id, r.item_id, r.edits) for r in several.collect()) == want
    bad = {x[0] for x in want}
    for pass_chars in (200, 10**6):
        kept = decontaminate.keep_clean(d, b, pass_chars)
        assert kept.columns == d.columns and {r.doc_id for r in kept.collect()} == {i for i, _ in docs} - bad
    assert decontaminate.find_leaks(d.limit(0), b).count() == decontaminate.find_leaks(d, b.limit(0)).count() == 0


# ---------------------------------------------------------------- spans, languages, fingerprints


def test_spans_are_the_later_runs(spark, odd):
    rng = random.Random(3)
    said = ["".join(rng.choice("abcdefg") for _ in range(3)) for _ in range(30)]
    sentence = lambda n: " ".join(rng.choice(said) for _ in range(n)) + rng.choice(".!?")
    pool = [sentence(n) for n in (2, 4, 5, 9, 13, 13, 20, 25, 40, 60)]
    docs = [(i, rng.choice((" ", "\n")).join(rng.choice(pool) if rng.random() < 0.5 else sentence(rng.randrange(1, 30)) for _ in range(rng.randrange(9)))) for i in range(50)]
    docs += [(None, pool[7]), (60, None), (61, ""), (3, docs[3][1])]
    seen = {}
    places = defaultdict(set)
    for i, text in docs:
        got = span_dedup.sentences(text or "")
        for length, least in ((1, span_dedup.ONE_WORDS), (2, span_dedup.PAIR_WORDS), (3, span_dedup.MIN_WORDS)):
            for a in range(len(got) - length + 1):
                run = got[a : a + length]
                if sum(len(x[2].split()) for x in run) >= least:
                    seen.setdefault(tuple(x[2] for x in run), set()).add((-1 if i is None else i, run[0][0], run[-1][1]))
    for at in seen.values():
        for i, lo, hi in sorted(at)[1:]:
            places[i] |= set(range(lo, hi))
    d = spark.createDataFrame([(i, t, 1, 2) for i, t in docs], "doc_id long, text string, start_char int, h1 int")
    got = defaultdict(set)
    spans = span_dedup.repeated_spans(d)
    for r in spans.collect():
        span = set(range(r.start_char, r.end_char))
        assert not span & got[-1 if r.doc_id is None else r.doc_id]
        got[-1 if r.doc_id is None else r.doc_id] |= span
    assert dict(got) == dict(places)
    kept = span_dedup.remove_spans(d, spans)
    assert kept.columns == d.columns
    for r in kept.collect():
        gone = places[-1 if r.doc_id is None else r.doc_id]
        text = next(t for i, t in docs if i == r.doc_id)
        assert r.text == (None if text is None else "".join(c for p, c in enumerate(text) if p not in gone))
    whole = span_dedup.remove_spans(odd, span_dedup.repeated_spans(odd))
    assert whole.columns == odd.columns and whole.count() == odd.count()


def test_language_of_held_out_documents(spark, odd):
    got = queries.op7_language(spark, "/root/testdata/sf0.01")
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "lang")
    away = got.join(docs, "doc_id").where("held_out AND lang IS NOT NULL").collect()
    assert len(away) > 100 and sum(r.lang_pred == r.lang for r in away) >= 0.98 * len(away)
    model = langid.fit(spark.read.parquet(f"{SF}/documents.parquet"))
    said = {r.doc_id: (r.lang_pred, r.score) for r in langid.predict(odd, model).collect()}
    assert said[3] == said[4] == said[7] == ("und", 0.0) and said[6][0] in model.langs and langid.predict(odd.limit(0), model).count() == 0
    # a tie between languages learned from the same text goes to the first by name
    twins = langid.fit(spark.createDataFrame([(1, "abc def", "bb"), (2, "abc def", "aa")], "doc_id long, text string, lang string"))
    assert twins.score(["abc"]) == (["aa"], [0.5])


def test_fingerprints_by_sets(spark, odd):
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text")
    rows = sorted((r.doc_id, r.text or "") for r in docs.collect())
    terms = {i: set(fingerprint._TERM.findall(t.lower())) for i, t in rows}
    df = Counter(w for s in terms.values() for w in s)
    n = len(rows)
    band = {w for w, c in df.items() if max(2, fingerprint.LOW * n) <= c <= max(2, fingerprint.HIGH * n)}
    lex = fingerprint.lexicon(docs)
    hashed = lambda s: {int(h) for h in fingerprint.term_hashes(" ".join(s))}
    assert {int(x) for x in lex} == hashed(band)

    def subsets(ws):
        out = []
        for salt in fingerprint._SALT:
            here = []
            for h in sorted(hashed(ws & band)):
                x = h * int(salt) % 2**64
                x ^= x >> 32
                if (x * int(fingerprint._MUL) % 2**64 >> 40) % fingerprint.SPARSE == 0:
                    here.append(h)
            out.append(tuple(here))
        return out

    got = {r.doc_id: r for r in fingerprint.compare_with_next(docs, lex).collect()}
    subs = {i: subsets(s) for i, s in terms.items()}
    for (i, _), (j, _) in zip(rows[:80], rows[1:81], strict=True):
        a, b = subs[i], subs[j]
        any_a, any_b = any(a), any(b)
        parts = got[i].fingerprint.split(".") if any_a else None
        assert any_a == (got[i].fingerprint[0] != "=")
        if any_a:
            assert [bool(x) for x in a] == [p != "-" for p in parts]
        if any_a and any_b:
            both = [(x, y) for x, y in zip(a, b, strict=True) if x or y]
            assert math.isclose(got[i].near_next, sum(x == y for x, y in both) / len(both))
    same = Counter(r.fingerprint for r in fingerprint.fingerprints(odd, lex).collect() if r.doc_id in (1, 2))
    assert len(same) == 1


def test_near_duplicates_against_exact_frequencies(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text")
    rows = sorted((r.doc_id, r.text or "") for r in docs.collect())
    grams = []
    for _, t in rows:
        w = t.lower().split()
        grams.append(Counter(tuple(w[i : i + 5]) for i in range(max(len(w) - 4, 1))) if w else Counter())
    df = Counter(g for c in grams for g in c)
    idf = {g: math.log((1 + len(rows)) / (1 + c)) + 1 for g, c in df.items()}
    got = {r.doc_id: r.class_id for r in near_dup.near_duplicates(docs).collect()}
    links = kept = 0
    for i in range(len(rows)):
        for j in range(i):
            both = grams[i].keys() & grams[j].keys()
            if both:
                low = sum(min(grams[i][g], grams[j][g]) * idf[g] for g in both)
                total = sum(n * idf[g] for k in (i, j) for g, n in grams[k].items())
                if low / (total - low) >= near_dup.THRESHOLD:
                    links += 1
                    kept += got[rows[i][0]] == got[rows[j][0]]
    print(f"links by exact frequencies: {links}, in one class: {kept}")
    assert links and kept >= 0.9 * links


def test_near_duplicates_odd_rows(spark, odd):
    got = Counter((r.doc_id, r.class_id) for r in near_dup.near_duplicates(odd).collect())
    assert got == Counter([(1, 1), (2, 1), (3, 3), (4, 3), (None, None), (5, 5), (5, 5), (6, 6), (7, 7), (5, 5)])
    kept = near_dup.keep_one(odd)
    assert kept.columns == odd.columns
    rows = rows_of(kept)
    assert sorted((k[0] or 0) for k in rows.elements()) == [0, 1, 3, 5, 5, 6, 7] and max(rows.values()) == 1
    twice = spark.createDataFrame([(None, "a b c d e f g"), (None, "a b c d e f g"), (9, "a b c d e f g"), (8, "q r s"), (8, "a b c d e f g")], "doc_id long, text string")
    assert {(r.doc_id, r.class_id) for r in near_dup.near_duplicates(twice).collect()} == {(None, 8), (9, 8), (8, 8)}
    assert rows_of(near_dup.keep_one(twice)) == Counter([(8, "a b c d e f g"), (8, "q r s")])


# ---------------------------------------------------------------- tokens


def test_all_code_points_are_tokenized_as_in_the_library():
    from tokenizers import Tokenizer

    ref, mine = Tokenizer.from_file(vocabulary_path()), bpe.WordBpe(vocabulary_path())
    points = [chr(p) for p in range(1, 0x20000) if not 0xD800 <= p < 0xE000]
    for c in range(0, len(points), 512):
        text = " ".join(f"a{x}b {x} 1{x}̴c" for x in points[c : c + 512])
        plain = "".join(x for x in text if not bpe.ODD.match(x))
        assert mine.encode(plain).tolist() == ref.encode(plain, add_special_tokens=False).ids
    for c in ("՘", "౜", "Ᲊ", "₝", "\U00010d50", "é̴", unicodedata.normalize("NFD", "ầ")):
        for text in (f"a{c}b", f"{c} {c}1", f"x {c}̖."):
            assert mine.encode(text).tolist() == ref.encode(text, add_special_tokens=False).ids


# ---------------------------------------------------------------- chat, pipeline


def test_chat_digests_of_odd_rows(spark, tmp_path):
    import hashlib

    rows = [(1, 0, "user", None), (1, 1, "assistant", "ok"), (1, 1, "assistant", "ok"), (2, 0, "assistant", ""), (3, 0, "user", "z" * 100_000)]
    spark.createDataFrame(rows, "conv_id long, turn int, role string, text string").write.parquet(str(tmp_path / "conversations.parquet"))
    got = {r.conv_id: r for r in queries.op1_chat(spark, str(tmp_path)).collect()}
    assert set(got) == {-7, 1, 2, 3} and got[1].n_turns == 3 and got[1].loss_chars == 4 and got[2].loss_chars == 0 and got[3].loss_chars == 0
    listed = "".join(f"{r}\n{t or ''}\n" for c, _, r, t in rows if c == 1)
    assert got[1].turns_sha256 == hashlib.sha256(listed.encode()).hexdigest()
    assert got[1].loss_sha256 == hashlib.sha256(b"okok").hexdigest()


def test_each_stage_on_odd_rows(spark, odd, tmp_path):
    spark.createDataFrame([(1, "Émile and the 12 others are ok and so on", 3)], "item_id long, text string, doc_id int").write.parquet(str(tmp_path / "benchmark.parquet"))
    sf = str(tmp_path)
    (_, language), (_, lines), (_, near), (_, leaks), (_, tokens) = corpus_pipeline.STAGES
    kept = language(spark, odd, sf)
    assert kept.columns == odd.columns and rows_of(kept) == Counter({k: n for k, n in rows_of(odd).items() if k[1] and any(map(str.isalpha, k[1]))})
    out = lines(spark, odd, sf)
    assert out.columns == odd.columns and out.count() == odd.count()
    texts = {r.doc_id: r.text for r in out.collect() if r.doc_id != 5}
    assert texts[2] == "" and texts[3] is None and texts[4] == "" and texts[1].startswith("the cat")
    assert rows_of(near(spark, odd, sf)) == rows_of(near_dup.keep_one(odd))
    out = leaks(spark, odd, sf)
    assert out.columns == odd.columns and rows_of(out) == rows_of(odd)
    assert tokens(spark, odd, sf).count() == odd.count()
    empty = odd.limit(0)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, sf).count() == 0


def test_pipeline_is_its_stages(spark):
    """The documents that brute force keeps: with a language, first of their class after line dedup, without a leak."""
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = {r.doc_id: r.text for r in docs.collect() if r.text and any(map(str.isalpha, r.text))}
    lettered = docs.where(docs.doc_id.isin(list(rows)))
    gone = defaultdict(set)
    for r in line_dedup.removed_lines(lettered, exact_chars=line_dedup.ANY_LENGTH).collect():
        gone[r.doc_id].add(r.line_no)
    rows = {i: "\n".join(x for n, x in enumerate(t.split("\n")) if n not in gone[i]) for i, t in rows.items()}
    d = spark.createDataFrame(list(rows.items()), "doc_id long, text string")
    heads = {r.class_id for r in near_dup.near_duplicates(d).collect()}
    items = [(r.item_id, decontaminate.normal(r.text)) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    index = decontaminate.build(items)
    ids = sorted(heads)
    leaks = {ids[x[0]] for x in decontaminate.search(index, [rows[i] for i in ids])}
    got = {r.doc_id: r.n_tokens for r in corpus_pipeline.run(spark, SF).collect()}
    assert set(got) == heads - leaks
    tok = bpe.WordBpe(vocabulary_path())
    assert all(len(tok.encode(rows[i])) == n for i, n in got.items())
