"""Line deduplication by a deletion-neighbourhood join, in DataFrame operations only.

A line of at least ``MIN_CHARS`` code points is removed if an earlier line, in order of (doc_id, line
number), equals it or is one edit (a code point put in, left out or changed) away from it. A shorter
line of ``exact_chars`` code points or more is removed if an earlier one equals it; shorter
lines of white space alone stay.

1. Equal lines become one, with its earliest place and its number of places.
2. Of two lines one edit apart, the shorter having r code points, the first or the last
   (r - 1) // 2 are equal. Lines that share such a half with no other line are out; they cannot have
   a partner. (A fixed number of marks, MARK_BITS bits, is broadcast so that the texts of most other
   lines need not be shuffled; likewise for variants that nothing shares.)
3. The rest emit the keys of all their variants with one code point deleted inside the half that may
   differ. Keys come from running exclusive-ors of rotated code point hashes, so a line's variants
   cost time linear in its length.
4. Equal variants meet. Lines of one length that agree after deleting the same place are all one edit
   apart, so the earliest of them stands for the group; a line that equals a variant of longer ones is
   one edit from each of them. So groups of any size give as many pairs as they have lines.
5. ``levenshtein`` verifies each pair, and every line that has an earlier partner goes.

Rows of a line, variant or partner that is hot are dealt over many tasks in each join.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from celldex.llm.common import cut, free_names, hot_keys, join_split, stored

MIN_CHARS, MARK_BITS = 16, 18
#: exact_chars that leaves no line out.
ANY_LENGTH = 1


def lines_of(docs: DataFrame, min_chars: int = MIN_CHARS) -> DataFrame:
    """doc_id, line_no (from 0), line: the parts of each text between newlines that are long enough."""
    parts = F.split(F.coalesce(docs["text"], F.lit("")), "\n", -1)
    return (
        docs.select(docs["doc_id"].cast("long").alias("doc_id"), F.posexplode(parts).alias("line_no", "line"))
        .where(F.length("line") >= min_chars)
    )


def _hashes() -> list[Column]:
    return [F.xxhash64("line").alias("h1"), F.xxhash64("line", F.lit(1)).alias("h2")]


def _halves() -> Column:
    """(side, own, key) for each half by which a line of n code points can be found, for r = n and n - 1."""
    n = F.length("line")
    out = []
    for own in (True, False):
        r = n if own else n - 1
        half = F.floor((r - 1) / 2).cast("int")
        for side, part in (("p", F.substring("line", F.lit(1), half)), ("s", F.substring("line", n - half + 1, half))):
            out.append(F.struct(F.lit(side).alias("side"), F.lit(own).alias("own"), F.xxhash64(F.lit(side), r, part).alias("half")))
    return F.array(*out)


def _places(rows: DataFrame) -> DataFrame:
    """Distinct lines: h1, h2, first and last place (doc_id, line_no), number of places, halves."""
    place = F.struct("doc_id", "line_no")
    return rows.groupBy("h1", "h2").agg(F.min(place).alias("first"), F.max(place).alias("last"), F.count("*").alias("places"), F.first("halves").alias("halves"))


def _rotated(x: str, by: str) -> Column:
    """The 64 bits of x turned left."""
    k = f"cast(({by}) % 64 as int)"
    return F.expr(f"CASE WHEN {k} = 0 THEN {x} ELSE shiftleft({x}, {k}) | shiftrightunsigned({x}, 64 - {k}) END")


def removed_lines(docs: DataFrame, min_chars: int = MIN_CHARS, exact_chars: int | None = None, bytewise: bool = False) -> DataFrame:
    """doc_id, line_no, kept_doc_id, kept_line_no, distance (0 or 1): each line to remove, and the
    earliest line that is as near to it as that (an equal one before one an edit away).

    Null texts count as empty; rows that repeat a doc_id count as one document; a null doc_id comes
    before all others. Lines below min_chars are only compared for equality, those below exact_chars
    (None: min_chars) not at all. An empty table gives an empty table. ``bytewise``: an edit is one of a
    byte of UTF-8, as some SQL engines count, so ``é`` is two edits away from ``e``, and one from ``è``.
    """
    rows = lines_of(docs, min_chars if exact_chars is None else min(min_chars, exact_chars))
    rows = rows.where((F.length("line") >= min_chars) | F.col("line").rlike(r"\S"))
    halves = F.when(F.length("line") >= min_chars, _halves())  # null: no partner but equal lines
    distinct = cut(_places(rows.select("doc_id", "line_no", *_hashes(), halves.alias("halves"))))

    keys = distinct.select("h1", "h2", F.explode("halves").alias("k")).select("h1", "h2", "k.side", "k.own", "k.half")
    shared = keys.groupBy("half").agg(F.count("*").alias("m"), F.max("own").alias("any_own")).where("m > 1 AND any_own").select("half")
    found = keys.join(shared, "half")
    wanted = cut(
        found.groupBy("h1", "h2").agg(F.collect_set(F.struct("side", "own", "half")).alias("ks"))  # at most four
        .join(distinct.select("h1", "h2", "first"), ["h1", "h2"])
    )

    texts = (
        _marked(rows.select("doc_id", "line_no", "line", *_hashes()), wanted, ["h1", "h2"])
        .join(wanted.withColumns({"w1": F.col("h1"), "w2": F.col("h2")}).drop("h1", "h2"), _is_first())  # one place each, so no key is hot
        .groupBy("h1", "h2")
        .agg(F.first("line").alias("line"), F.first("first").alias("first"), F.first("ks").alias("ks"))
    )
    texts = cut(texts)

    pairs = cut(_candidate_pairs(texts, bytewise))
    left = texts.select(F.col("h1").alias("a1"), F.col("h2").alias("a2"), F.col("line").alias("line_a"))
    right = texts.select(F.col("h1").alias("b1"), F.col("h2").alias("b2"), F.col("line").alias("line_b"))
    of_a, of_b = (hot_keys(pairs.groupBy(*k).agg(F.count("*").alias("n"))) for k in (["a1", "a2"], ["b1", "b2"]))
    both = join_split(pairs, left, ["a1", "a2"], of_a, ["b1", "b2"])
    near = (
        join_split(both, right, ["b1", "b2"], of_b, ["a1", "a2"])
        .where(F.levenshtein(*(_units(c, bytewise) for c in ("line_a", "line_b")), 1) == 1)
        .groupBy(F.col("b1").alias("h1"), F.col("b2").alias("h2"))
        .agg(F.min("first_a").alias("near"))
    )
    changed = cut(distinct.select("h1", "h2", "first", "places", (~F.col("first").eqNullSafe(F.col("last"))).alias("many")).join(near, ["h1", "h2"], "left").where("many OR near IS NOT NULL"))
    here = F.struct("doc_id", "line_no")
    again = join_split(rows.select("doc_id", "line_no", *_hashes()), changed, ["h1", "h2"], hot_keys(distinct.withColumnRenamed("places", "n")), ["doc_id", "line_no"])
    return (
        again.where(~here.eqNullSafe(F.col("first")) | F.col("near").isNotNull())
        .withColumn("equal", ~here.eqNullSafe(F.col("first")))
        .withColumn("kept", F.when(F.col("equal"), F.col("first")).otherwise(F.col("near")))
        .select("doc_id", "line_no", F.col("kept.doc_id").alias("kept_doc_id"), F.col("kept.line_no").alias("kept_line_no"), F.when(F.col("equal"), 0).otherwise(1).alias("distance"))
        .distinct()
    )


def _is_first() -> Column:
    return (
        (F.col("h1") == F.col("w1")) & (F.col("h2") == F.col("w2"))
        & F.col("doc_id").eqNullSafe(F.col("first.doc_id")) & (F.col("line_no") == F.col("first.line_no"))
    )


def _marked(rows: DataFrame, keys: DataFrame, on: list[str]) -> DataFrame:
    """The rows whose key may be among keys: a fixed number of marks, MARK_BITS bits, is broadcast."""
    mark = F.pmod(F.xxhash64(*on, F.lit(2)), F.lit(1 << MARK_BITS))
    marks = keys.select(mark.alias("mark")).distinct()  # at most 2^MARK_BITS numbers
    return rows.withColumn("mark", mark).join(F.broadcast(marks), "mark", "left_semi").drop("mark")


def _units(line: str, bytewise: bool) -> Column:
    """The line itself, or with a code point in place of each of its bytes."""
    return F.decode(F.encode(line, "UTF-8"), "ISO-8859-1") if bytewise else F.col(line)


def _same_keys(bytewise: bool) -> Column:
    """Keys of lines that differ at one place: all who share one are one edit apart.

    Bytewise only code points of one size that differ in one byte are, so there is a key for each byte.
    """
    if not bytewise:
        return F.xxhash64("half", "i", "variant")
    size = F.octet_length("c")
    rest = F.transform(F.sequence(F.lit(1), size), lambda j: F.xxhash64("half", "i", "variant", size, j, F.overlay(F.hex(F.encode("c", "UTF-8")), F.lit(""), j * 2 - 1, F.lit(2))))
    return F.explode(F.when(size == 1, F.array(F.xxhash64("half", "i", "variant"))).otherwise(rest))


def _candidate_pairs(texts: DataFrame, bytewise: bool = False) -> DataFrame:
    """(a1, a2, first_a) earlier than (b1, b2): lines that share a variant inside a half."""
    chars = texts.select("h1", "h2", "first", "ks", F.length("line").alias("n"), F.posexplode(F.split("line", "")).alias("i", "c"))
    chars = chars.withColumn("x", F.xxhash64("c")).withColumn("x", _rotated("x", "i"))
    order = "PARTITION BY h1, h2 ORDER BY i"
    ran = chars.select(
        "h1", "h2", "first", "ks", "n", "i", "c",
        F.expr(f"coalesce(bit_xor(x) OVER ({order} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0L)").alias("before"),
        F.expr(f"bit_xor(x) OVER ({order} ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)").alias("upto"),
        F.expr("bit_xor(x) OVER (PARTITION BY h1, h2)").alias("whole"),
    )
    # without the code point at i, those behind it move down by one place
    ran = ran.withColumn("behind", F.col("whole").bitwiseXOR(F.col("upto"))).withColumn("variant", F.col("before").bitwiseXOR(_rotated("behind", "63")))
    at = ran.select("h1", "h2", "first", "n", "i", "c", "variant", "whole", F.explode("ks").alias("k")).select("h1", "h2", "first", "n", "i", "c", "variant", "whole", "k.*")
    half = F.expr("floor(((CASE WHEN own THEN n ELSE n - 1 END) - 1) / 2)")
    inside = F.when(F.col("side") == "p", F.col("i") >= half).otherwise(F.col("i") < F.col("n") - half)
    same = at.where("own").where(inside).select("h1", "h2", "first", F.lit("same").alias("role"), _same_keys(bytewise).alias("g"))
    whole = at.where("own AND i = 0").select("h1", "h2", "first", F.lit("whole").alias("role"), F.xxhash64("half", F.lit(-1), "whole").alias("g"))
    lost = (F.octet_length("c") == 1) if bytewise else F.lit(True)
    longer = at.where("NOT own").where(inside & lost).select("h1", "h2", "first", F.lit("longer").alias("role"), F.xxhash64("half", F.lit(-1), "variant").alias("g")).distinct()
    variants = stored(same.union(whole).union(longer))
    many = cut(variants.groupBy("g").agg(F.count("*").alias("n")).where("n > 1"))
    met = _marked(variants, many, ["g"])
    me = F.struct("first", "h1", "h2")
    groups = met.groupBy("g").agg(
        F.count("*").alias("n"),
        F.min(F.when(F.col("role") == "same", me)).alias("earliest"),
        F.min(F.when(F.col("role") == "whole", me)).alias("whole"),
    ).where("n > 1").drop("n")
    met = join_split(met, groups, ["g"], hot_keys(many), ["h1", "h2"])
    met = met.withColumn("other", F.when(F.col("role") == "same", F.col("earliest")).when(F.col("role") == "longer", F.col("whole")))
    met = met.where("other IS NOT NULL").withColumn("me", me).where("me <> other")
    return met.select(F.least("me", "other").alias("a"), F.greatest("me", "other").alias("b")).distinct().select(
        F.col("a.h1").alias("a1"), F.col("a.h2").alias("a2"), F.col("a.first").alias("first_a"), F.col("b.h1").alias("b1"), F.col("b.h2").alias("b2")
    )


def drop_lines(docs: DataFrame, min_chars: int = MIN_CHARS, exact_chars: int | None = None) -> DataFrame:
    """docs with the removed lines gone from ``text``; every row and every other column stays.

    ``n_chars``, where there is such a column, is brought up to date. A null text stays null.
    """
    doc, at, new = free_names(docs, "line_doc", "line_gone", "line_text")
    gone = removed_lines(docs, min_chars, exact_chars).groupBy(F.col("doc_id").alias(doc)).agg(F.collect_set("line_no").alias(at))  # at most the lines of one text
    kept = F.array_join(
        F.transform(
            F.filter(
                F.transform(F.split("text", "\n", -1), lambda line, i: F.struct(line.alias("line"), i.alias("i"))),
                lambda x: ~F.array_contains(at, x["i"]),
            ),
            lambda x: x["line"],
        ),
        "\n",
    )
    out = docs.join(gone, docs["doc_id"].eqNullSafe(gone[doc]), "left")
    text = F.when(F.col(at).isNull() | F.col("text").isNull(), F.col("text")).otherwise(kept)
    cols = []
    for name in docs.columns:
        if name == "text":
            cols.append(F.col(new).alias("text"))
        elif name == "n_chars":
            cols.append(F.when(F.col(at).isNull(), F.col("n_chars")).otherwise(F.length(new)).cast(docs.schema[name].dataType).alias("n_chars"))
        else:
            cols.append(F.col(name))
    return out.withColumn(new, text).select(*cols)
