"""Line dedup by a segment-partition edit join, in DataFrame functions only.

Two lines within ``edits`` edits share one of edits + 1 segments of the shorter line, at nearly the same place in the longer one. So each distinct line
gives out its own segments, and the substrings that could equal a segment of a line of its length or up to ``edits`` shorter; both are hashed with the
length and the number of the segment. Lines that meet under a hash are candidates. Only hashes travel; texts are fetched for candidates.

Groups are never expanded into all pairs. First every line of a group is verified against the group's earliest line. Only lines that this leaves without
an earlier near line are then compared with the others of their groups, behind a filter on the counts of 32 characters that edits can't move further: lines of one
template, which share segments but not words, don't pass it, so that pairs grow with the lines that are nearly near and not with the square of a group.
Pairs are verified by a banded bit-parallel edit distance on what remains after their common start and end.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialise

#: Characters whose counts make the filter, sixteen to a number.
COUNTED = " etaoinsrhldcumfgpywbvk.,xjqz012"


def chosen(edits: int) -> list[tuple[int, int, int]]:
    """(how much shorter the indexed line is, its segment, shift of the substring from the segment's place): what a line has to probe.

    With ``less`` the difference of lengths, a shift is needed only if the edits before the segment and those after it can both be paid.
    """
    out = []
    for less in range(edits + 1):
        for i in range(edits + 1):
            for shift in range(-edits, edits + 1):
                from_left = abs(shift) <= i
                from_right = abs(shift - less) <= edits - i
                if from_left and from_right:
                    out.append((less, i, shift))
    return out


def segment(length: Column, edits: int, i: Column) -> tuple[Column, Column]:
    """Start, from 0, and length of segment ``i`` of a line; the last ones are longer by one where the length doesn't divide."""
    base = F.floor(length / (edits + 1)).cast("int")
    longer = length - base * (edits + 1)
    first_longer = F.lit(edits + 1) - longer
    return base * i + F.greatest(i - first_longer, F.lit(0)), base + F.when(i >= first_longer, 1).otherwise(0)


def character_counts(line: Column) -> Column:
    """Counts, modulo 8, of the counted characters, in a cyclic code of four bits in which numbers that follow each other differ in one bit."""

    def code(c: str) -> Column:
        ones = F.call_function("shiftleft", F.lit(1), (F.length(line) - F.length(F.replace(line, F.lit(c), F.lit("")))).bitwiseAND(F.lit(7))) - 1
        return ones.bitwiseAND(F.lit(15)).bitwiseXOR(F.shiftright(ones, 4)).cast("long")

    packed = lambda chars: reduce(lambda a, b: a.bitwiseOR(b), [F.shiftleft(code(c), 4 * k) for k, c in enumerate(chars)])
    return F.struct(*[packed(COUNTED[i : i + 16]).alias(f"c{i // 16}") for i in range(0, len(COUNTED), 16)])


def counts_allow(a: Column, b: Column, edits: int) -> Column:
    """False only if the counted characters alone need more than ``edits`` edits: an edit moves two counts by one, or one. Differences from 4 on count as less, never as more."""
    apart = [F.bit_count(a[f"c{i}"].bitwiseXOR(b[f"c{i}"])) for i in range(len(COUNTED) // 16)]
    return reduce(lambda x, y: x + y, apart) <= 2 * edits


def common_start(a: Column, b: Column, most: Column, end: bool = False) -> Column:
    """Characters that ``a`` and ``b`` have in common at the start, or at the end; ``most`` at most. Found by halving."""
    take = F.right if end else F.left
    return F.aggregate(
        F.sequence(F.lit(28), F.lit(0), F.lit(-1)),
        F.lit(0),
        lambda n, bit: F.when((n + F.call_function("shiftleft", F.lit(1), bit) <= most) & (take(a, n + F.call_function("shiftleft", F.lit(1), bit)) == take(b, n + F.call_function("shiftleft", F.lit(1), bit))), n + F.call_function("shiftleft", F.lit(1), bit)).otherwise(n),
    )


def banded_distance(pattern: Column, text: Column, edits: int) -> Column:
    """Edit distance of two arrays of characters whose sizes differ by ``edits`` at most; any number over ``edits`` if it is larger than that.

    Bit vectors on a band of 2 * edits + 1 diagonals: bit b of column i stands for row i - edits + b. The distance is followed down the lowest diagonal to
    the last row, then along it.
    """
    width = 2 * edits + 1
    mask = (1 << width) - 1
    n = F.size(pattern)
    start = F.struct(
        F.lit(((1 << (edits + 1)) - 1) << edits).alias("vp"),
        F.lit(0).alias("vn"),
        F.least(n, F.lit(edits)).alias("d"),
    )

    def step(s: Column, i: Column) -> Column:
        c = F.get(text, i)
        match = reduce(lambda x, y: x.bitwiseOR(y), [F.when(F.get(pattern, F.when(i - edits + b >= 0, i - edits + b)) == c, 1 << b).otherwise(0) for b in range(width)])

        def move(m: Column) -> Column:
            d0 = (m.bitwiseAND(s["vp"]) + s["vp"]).bitwiseXOR(s["vp"]).bitwiseOR(m).bitwiseOR(s["vn"]).bitwiseAND(F.lit(mask))

            def then(d0: Column) -> Column:
                hp = s["vn"].bitwiseOR(F.lit(mask).bitwiseXOR(d0.bitwiseOR(s["vp"])))
                hn = d0.bitwiseAND(s["vp"])
                below = F.shiftright(d0, 1)
                row = n - 1 + edits - i  # the last row's bit, once the band has reached it
                along = F.when(hp.bitwiseAND(F.call_function("shiftleft", F.lit(1), row)) != 0, 1).otherwise(0) - F.when(hn.bitwiseAND(F.call_function("shiftleft", F.lit(1), row)) != 0, 1).otherwise(0)
                down = F.when(d0.bitwiseAND(F.lit(1 << (width - 1))) != 0, 0).otherwise(1)
                return F.struct(
                    hn.bitwiseOR(F.lit(mask).bitwiseXOR(below.bitwiseOR(hp))).alias("vp"),
                    below.bitwiseAND(hp).alias("vn"),
                    (s["d"] + F.when(i < n - edits, down).otherwise(along)).alias("d"),
                )

            return bound(d0, then)

        # once the lowest diagonal is too far off it can't come back: distances along a diagonal never fall
        over = (i < n - edits) & (s["d"] > 2 * edits)
        return F.when(over, s).otherwise(bound(match, move))

    steps = F.when(F.size(text) > 0, F.sequence(F.lit(0), F.size(text) - 1)).otherwise(F.array().cast("array<int>"))
    return F.when((n == 0) | (F.size(text) == 0), F.greatest(n, F.size(text))).otherwise(F.aggregate(steps, start, step, lambda s: s["d"]))


def characters(s: Column) -> Column:
    return F.when(F.length(s) > 0, F.split(s, "")).otherwise(F.array().cast("array<string>"))


def bound(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of a value that is computed once."""
    return F.element_at(F.transform(F.array(value), body), 1)


def near(a: str, b: str, pairs: DataFrame, edits: int) -> DataFrame:
    """The rows of ``pairs`` whose strings in columns ``a`` and ``b`` are within ``edits`` edits."""

    def distance(s: Column, e: Column) -> Column:
        middle = lambda c: characters(F.substring(F.col(c), s + 1, F.length(c) - s - e))
        return bound(F.struct(middle(a).alias("a"), middle(b).alias("b")), lambda m: banded_distance(m["a"], m["b"], edits))

    least = F.least(F.length(a), F.length(b))
    trimmed = bound(common_start(F.col(a), F.col(b), least), lambda s: bound(common_start(F.col(a), F.col(b), least - s, end=True), lambda e: distance(s, e)))
    return pairs.where(F.when(F.abs(F.length(a) - F.length(b)) <= edits, trimmed <= edits).otherwise(False))


def lines_of(docs: DataFrame, key: str, text: str) -> DataFrame:
    """(key, at, line): the lines of each row, counted from 0. Rows with null text have none."""
    return docs.select(docs[key].alias("key"), F.posexplode(F.split(docs[text], "\n", -1)).alias("at", "line"))


#: log2 of the bits of the largest sieve: two million rows of two longs, which is what goes to all executors at most.
SIEVE_BITS = 27


def sifted(rows: DataFrame, column: str, values: DataFrame) -> DataFrame:
    """The rows whose hash is, or may be, among the distinct ``values``; none that is gets lost.

    A bitmap of the hashes, 128 bits for each or as many as the largest bitmap has, spares a shuffle of the rows that a join would drop. Where that leaves less than
    four bits for each, the values are joined.
    """
    n = max(1, values.count())
    wanted = max(16, min(SIEVE_BITS, (128 * n - 1).bit_length()))
    if 4 * n > 1 << wanted:
        return rows.join(values.select(column).distinct(), column, "left_semi")
    mask = F.lit((1 << wanted) - 1)
    bit = F.col(column).bitwiseAND(mask)
    word = F.call_function("shiftleft", F.lit(1).cast("bigint"), bit.bitwiseAND(F.lit(63)).cast("int"))
    through = values.groupBy(F.shiftright(bit, 6).alias("_word")).agg(F.bit_or(word).alias("_bits"))
    # never null, so that no test for null computes the hash again
    joined = rows.withColumn("_word", F.shiftright(bit, 6)).join(F.broadcast(through), "_word")
    return joined.where(F.getbit("_bits", bit.bitwiseAND(F.lit(63)).cast("int")) == 1).drop("_word", "_bits")


def segments(full: DataFrame, edits: int, least_chars: int) -> DataFrame:
    """(h, h2, g, own): for each line of ``least_chars`` characters the hashes under which it may meet near lines. own: of its own segments."""
    probes = F.array(*[F.struct(F.lit(less).alias("less"), F.lit(i).alias("i"), F.lit(shift).alias("shift")) for less, i, shift in chosen(edits)])
    # four bytes for each character, so that pieces are cut without counting characters
    rows = full.select("h", "h2", "line", F.length("line").alias("n")).where(F.col("n") >= least_chars)
    rows = rows.select("h", "h2", "n", F.encode("line", "UTF-32").alias("wide")).select("h", "h2", "n", "wide", F.explode(probes).alias("p"))
    start, size = segment(F.col("n") - F.col("p.less"), edits, F.col("p.i"))
    start = start + F.col("p.shift")
    fits = (F.col("n") - F.col("p.less") >= least_chars) & (start >= 0) & (start + size <= F.col("n"))
    g = F.xxhash64("p.i", F.col("n") - F.col("p.less"), F.substring("wide", 4 * start + 1, 4 * size))
    return rows.where(fits).select("h", "h2", g.alias("g"), ((F.col("p.less") == 0) & (F.col("p.shift") == 0)).alias("own"))


def repeated_lines(docs: DataFrame, edits: int = 2, least_chars: int = 32, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, at, h) of the lines that have an earlier line which is the same, or within ``edits`` edits if both have ``least_chars`` characters. h: the line's hash.

    Earlier: in a row with a lesser key, or further up in the same row. Blank lines (no character but white space) never count.
    Rows with a null key take no part. Rows that repeat a key share their lines' places: equal lines at one place are one line.
    """
    full = lines_of(docs.where(docs[key].isNotNull()), key, text).select("key", "at", "line", F.xxhash64("line").alias("h"), F.xxhash64(F.lit(1), "line").alias("h2"))
    # blank lines aren't among these, and so neither among first lines nor among members below
    known = materialise(full.where(F.col("line").rlike(r"\S")).select("key", "at", "h", "h2"), "line_hashes")
    # the first place of each distinct line; a place within a row is found after the row
    per_row = known.groupBy("h", "h2", "key").agg(F.min("at").alias("at"))
    firsts = materialise(per_row.groupBy("h", "h2").agg(F.min("key").alias("key"), F.min_by("at", "key").alias("at")), "first_lines")
    # hashes under which different lines meet; what passes their sieve by chance meets none and goes when groups are formed again
    pieces = segments(full, edits, least_chars)

    met = materialise(pieces.groupBy("g").agg(F.min("h").alias("lo"), F.max("h").alias("hi")).where("lo <> hi").select("g"), "met")
    likely = sifted(pieces, "g", met).select("g", "h", "h2", "own")
    members = likely.groupBy("g", "h", "h2").agg(F.max("own").alias("own")).join(firsts, ["h", "h2"])
    members = materialise(members.select("g", "own", "h", "h2", F.struct("key", "at", "h2").alias("o")), "members")
    groups = members.groupBy("g").agg(F.min("h").alias("lo"), F.max("h").alias("hi"), F.max("own").alias("any_own")).where("lo <> hi and any_own").select("g")
    members = members.join(groups, "g")
    asked = materialise(members.select("h", "h2").distinct(), "asked")
    # copies of a line are one before they are shuffled
    texts = sifted(full.select("h", "h2", "line"), "h", asked).groupBy("h", "h2").agg(F.first("line").alias("line")).join(asked, ["h", "h2"])
    texts = materialise(texts.withColumn("counts", character_counts(F.col("line"))), "texts")
    members = members.join(texts.select("h", "h2", "counts"), ["h", "h2"])
    texts = texts.drop("counts")
    early = texts.select(F.col("h").alias("h_early"), F.col("h2").alias("h2_early"), F.col("line").alias("line_early"))

    def verified(pairs: DataFrame) -> DataFrame:
        """Of pairs (h, o, h_early, o_early) those within the edits, as (h, o)."""
        both = pairs.distinct().withColumns({"h2": F.col("o.h2"), "h2_early": F.col("o_early.h2")}).join(texts, ["h", "h2"]).join(early, ["h_early", "h2_early"])
        return near("line", "line_early", both, edits).select("h", "o").distinct()

    # against the earliest of each group
    first = members.groupBy("g").agg(F.min(F.struct("o", "h", "counts")).alias("f"))
    pairs = members.join(first, "g").where(F.col("o") > F.col("f.o")).where(counts_allow(F.col("counts"), F.col("f.counts"), edits))
    found = materialise(verified(pairs.select("h", "o", F.col("f.h").alias("h_early"), F.col("f.o").alias("o_early"))), "near_first")
    # the rest against all earlier lines of their groups
    x, y = members.join(found, ["h", "o"], "left_anti").alias("x"), members.alias("y")
    meet = (F.col("x.g") == F.col("y.g")) & (F.col("y.o") < F.col("x.o")) & (F.col("x.own") | F.col("y.own")) & counts_allow(F.col("x.counts"), F.col("y.counts"), edits)
    more = x.join(y, meet).select(F.col("x.h").alias("h"), F.col("x.o").alias("o"), F.col("y.h").alias("h_early"), F.col("y.o").alias("o_early"))
    gone = found.unionAll(materialise(verified(more), "near_others")).select("h", F.col("o.h2").alias("h2")).distinct()
    same = known.join(firsts.withColumnsRenamed({"key": "key_first", "at": "at_first"}), ["h", "h2"])
    same = same.where((F.col("key") != F.col("key_first")) | (F.col("at") != F.col("at_first"))).select("key", "at", "h")
    return same.unionAll(firsts.join(gone, ["h", "h2"]).select("key", "at", "h"))


def dedup_lines(docs: DataFrame, edits: int = 2, least_chars: int = 32, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The rows and columns of ``docs`` with ``text`` freed of repeated lines, and two more columns: n_lines and n_dropped.

    What counts as repeated is told at ``repeated_lines``. Kept lines stay in their order, joined by a line feed. A row whose lines all go has an empty text. Null
    texts stay null, with 0 lines. Of rows that repeat a key each loses a line only where its own line is the repeated one. Existing columns n_lines and n_dropped are replaced.
    """
    gone = repeated_lines(docs, edits, least_chars, key, text).groupBy("key").agg(F.collect_set(F.struct("at", "h")).alias("gone"))
    plain = docs.drop("n_lines", "n_dropped")
    parts = F.split(F.col(f"d.{text}"), "\n", -1)

    def without(lines: Column) -> Column:
        """(text, dropped lines): places are taken out as a set, so that time goes with the lines and not with lines times dropped lines."""
        own = F.transform(F.filter(F.col("g.gone"), lambda x: F.xxhash64(F.get(lines, x["at"])) == x["h"]), lambda x: x["at"])
        left = F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), own)
        return F.struct(F.array_join(F.transform(left, lambda i: F.get(lines, i)), "\n").alias("text"), (F.size(lines) - F.size(left)).alias("n_dropped"))

    joined = plain.alias("d").join(gone.alias("g"), F.col(f"d.{key}") == F.col("g.key"), "left")
    freed = F.when(F.col("g.gone").isNotNull() & F.col(f"d.{text}").isNotNull(), bound(parts, without))
    joined = joined.select(F.struct("d.*").alias("d"), freed.alias("freed"), F.coalesce(F.size(parts), F.lit(0)).alias("n_lines"))
    kept = F.when(F.col("freed").isNull(), F.col("d")[text]).otherwise(F.col("freed.text"))
    return joined.select(*(kept.alias(c) if c == text else F.col("d")[c].alias(c) for c in plain.columns), "n_lines", F.coalesce("freed.n_dropped", F.lit(0)).alias("n_dropped"))


#: The same by comparing all lines of about one length.
ORACLE = """
WITH parts AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS pos FROM documents WHERE text IS NOT NULL),
named AS (SELECT doc_id, pos, line, regexp_replace(line, '\\s', '', 'g') <> '' AS seen FROM parts),
firsts AS (SELECT line, min((doc_id, pos)) AS o, length(line) AS n FROM named WHERE seen GROUP BY line),
near AS (SELECT DISTINCT b.line FROM (SELECT *, n + unnest([-2, -1, 0, 1, 2]) AS other FROM firsts) a JOIN firsts b ON a.other = b.n AND a.o < b.o WHERE a.n >= 32 AND b.n >= 32 AND levenshtein(a.line, b.line) <= 2),
kept AS (SELECT doc_id, pos, line, NOT seen OR ((doc_id, pos) = o AND near.line IS NULL) AS keep FROM named LEFT JOIN firsts USING (line) LEFT JOIN near USING (line))
SELECT d.doc_id, CASE WHEN d.text IS NULL THEN NULL ELSE coalesce(k.text, '') END AS text, coalesce(k.n_lines, 0) AS n_lines, coalesce(k.n_dropped, 0) AS n_dropped
FROM documents d LEFT JOIN (SELECT doc_id, string_agg(line, chr(10) ORDER BY pos) FILTER (keep) AS text, count(*) AS n_lines, count(*) FILTER (NOT keep) AS n_dropped FROM kept GROUP BY doc_id) k USING (doc_id)
"""
