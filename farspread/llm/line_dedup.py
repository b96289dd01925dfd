"""Line deduplication by winnowing, as DataFrame expressions only.

A document is the sequence of its lines.  From every window of `window` consecutive lines that are
not all blank, the line of least hash is selected (the rightmost of equals): equal windows select
equal lines at equal offsets, so two documents that share `window` lines in a row are guaranteed to
share a selected position.  A selected position is joined under its hash *in its window* (128 bits),
so occurrences of a common line part by their neighbours and a hot line never pairs its documents;
the partner is the first occurrence of that fingerprint, an aggregate that combines map-side.
Matches are extended both ways: each window of a repeated run has its own fingerprint, and the
matched windows together are the whole run, wherever its parts occurred first.  Stretches of
blank lines, which select nothing, are reached from the nearest lines on both sides.  Of every run
of at least `window` equal lines, not all blank, that occurs earlier anywhere, the later copy is
deleted; the work is linear in the lines.

With `alone`, a line of at least that many words is a run of its own, whatever its neighbours: a
passage written as one line is found as well.  Shorter lines that repeat among other neighbours stay.

Edge cases: null text is one empty line and loses nothing; blank lines alone are no run but go
inside one; a document of fewer than `window` lines has no run but a line of `alone` words; rows that
repeat a doc_id and text are one document and get the same result; rows that share a doc_id with
other texts are judged apart; a null doc_id ranks before all others; an empty table gives an empty
result; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from farspread.llm.frames import pick, stored

WINDOW = 2
#: Words from which on a single line is a passage.
ALONE = 50
GAP, WORD = r"[\x20\x09-\x0D]", r"[^\x20\x09-\x0D]+"
#: Kinds of stretches; only stretches of one kind can be equal.
_WINDOW, _AFTER, _AFTER_MIXED, _BEFORE, _BEFORE_MIXED, _ALONE = range(6)


def _span(a: Column, m: Column, e: Column, key: Callable[[str], Column]) -> Column:
    """Stretch that starts at line a and, if it is a copy, deletes lines m to e - 1."""
    return F.struct(a.alias("a"), m.alias("m"), e.alias("e"), key("h1").alias("k1"), key("h2").alias("k2"))


def _picked(window: int) -> Column:
    """The selected line of every window as (hash, offset); null where all lines are blank."""
    here = lambda i: F.array(*[F.when(F.get("solid", i + F.lit(o)), F.struct(F.get("h1", i + F.lit(o)).alias("h"), F.lit(-o).alias("back"))) for o in range(window)])
    starts = F.sequence(F.lit(0), F.size("solid") - F.lit(window))
    return F.when(F.size("solid") >= window, F.transform(starts, lambda i: F.array_min(here(i)))).otherwise(F.array())


def _windows(window: int) -> Column:
    """Every window with a line that is not blank, keyed by its selected line and that line's surroundings."""
    key = lambda p, i: lambda h: F.xxhash64(F.lit(_WINDOW), p["h"], p["back"], F.slice(h, i + F.lit(1), F.lit(window)))
    return F.transform("picked", lambda p, i: F.when(p.isNotNull(), _span(i, i, i + F.lit(window), key(p, i))))


def _gaps(window: int) -> Column:
    """(line before, line after, are all equal?) of every stretch of `window` blank lines or more; -1 and n stand for the ends."""
    wide = F.filter(F.zip_with("ends", F.slice("ends", F.lit(2), F.size("ends")), lambda s, t: F.struct(s.alias("s"), t.alias("t"))), lambda g: g["t"] - g["s"] > window)
    even = lambda g: F.size(F.array_distinct(F.slice("h1", g["s"] + F.lit(2), g["t"] - g["s"] - F.lit(1)))) == 1
    return F.transform(wide, lambda g: F.struct(g["s"].alias("s"), g["t"].alias("t"), even(g).alias("even")))


def _gap_parts(window: int) -> tuple[Column, Column]:
    """The first parts of each gap with the line before it, and its last parts with the line after it.

    A part is keyed by its length where its blank lines are all the same, else by all of them.
    """

    def keyed(same: int, mixed: int, line: Column, first: Column, count: Column, even: Column) -> Callable[[str], Column]:
        def key(h: str) -> Column:
            part = F.slice(h, first + F.lit(1), count)
            return F.when(even | (F.size(F.array_distinct(part)) == 1), F.xxhash64(F.lit(same), F.get(h, line), F.get(h, first), count)).otherwise(F.xxhash64(F.lit(mixed), F.get(h, line), part))

        return key

    def after(g: Column) -> Column:
        s = g["s"]
        return F.transform(F.sequence(s + F.lit(window + 1), g["t"]), lambda z: _span(s, z - F.lit(1), z, keyed(_AFTER, _AFTER_MIXED, s, s + F.lit(1), z - s - F.lit(1), g["even"])))

    def before(g: Column) -> Column:
        t = g["t"]
        return F.transform(F.sequence(g["s"] + F.lit(1), t - F.lit(window)), lambda a: _span(a, a, a + F.lit(1), keyed(_BEFORE, _BEFORE_MIXED, t, a, t - a, g["even"])))

    every = lambda parts, real: F.flatten(F.transform(F.filter("gaps", real), parts))
    return every(after, lambda g: g["s"] >= 0), every(before, lambda g: g["t"] < F.size("solid"))


def _alone(words: int) -> Column:
    key = lambda i: lambda h: F.xxhash64(F.lit(_ALONE), F.get(h, i))
    # a line of that many words has at least one character each and one between two; counting stops at the last of them
    long = lambda s: F.when(F.length(s) >= 2 * words - 1, F.rlike(s, F.lit(rf"^(?:{GAP}*+{WORD}+){{{words}}}")))
    return F.transform("lines", lambda s, i: F.when(long(s), _span(i, i, i + F.lit(1), key(i))))


def _copies(lines: DataFrame, window: int, alone: int | None) -> DataFrame:
    """(d, x, m, e): in document (d, x) the lines m to e - 1 belong to a run that occurs earlier."""
    spark = lines.sparkSession
    hashed = lambda seed: F.transform("lines", lambda s: F.xxhash64(F.lit(seed), s))
    some = lines.select("d", "x", hashed(1).alias("h1"), hashed(2).alias("h2"), F.transform("lines", lambda s: F.trim(s) != "").alias("solid"), *(["lines"] if alone else []))
    solid = F.filter(F.sequence(F.lit(0), F.size("solid") - F.lit(1)), lambda j: F.get("solid", j))
    some = some.withColumn("ends", F.concat(F.array(F.lit(-1)), solid, F.array(F.size("solid")))).withColumn("picked", _picked(window)).withColumn("gaps", _gaps(window))
    every = F.concat(_windows(window), *_gap_parts(window), *([_alone(alone)] if alone else []))
    marks = some.select("d", "x", F.explode(every).alias("s")).where("s is not null").select("d", "x", "s.*")
    marks = stored(spark, marks, "marks")
    first = marks.groupBy("k1", "k2").agg(F.min(F.struct("d", "x", "a")).alias("f"), F.count(F.lit(1)).alias("n")).where("n > 1")
    first = stored(spark, first.select("k1", "k2", "f.*").toDF("k1", "k2", "d0", "x0", "a0"), "first")
    # both sides are read from files, so a fingerprint that very many documents share can be split
    again = marks.join(first, ["k1", "k2"]).where(~((F.col("d") == F.col("d0")) & (F.col("x") == F.col("x0")) & (F.col("a") == F.col("a0"))))
    return again.select("d", "x", "m", "e")


def repeated_lines(docs: DataFrame, window: int = WINDOW, with_text: bool = False, alone: int | None = None) -> DataFrame:
    """Per document row: doc_id, n_lines, n_removed, kept_sha256, and kept_text if asked for."""
    text = F.coalesce(F.col("text"), F.lit(""))
    keyed = pick(docs, "doc_id", "text").select("doc_id", F.coalesce("doc_id", F.lit(-(1 << 63))).alias("d"), text.alias("text"), F.xxhash64(text).alias("x"))
    lines = keyed.withColumn("lines", F.split("text", "\n", -1))
    marked = F.array_distinct(F.flatten(F.transform(F.collect_set(F.struct("m", "e")), lambda s: F.sequence(s["m"], s["e"] - F.lit(1)))))
    lost = _copies(lines, window, alone).groupBy("d", "x").agg(marked.alias("gone"))
    both = lines.join(lost, ["d", "x"], "left")
    left = F.transform(F.array_except(F.sequence(F.lit(0), F.size("lines") - F.lit(1)), "gone"), lambda i: F.get("lines", i))
    kept = F.when(F.col("gone").isNull(), F.col("text")).otherwise(F.array_join(left, "\n"))
    out = both.select("doc_id", F.size("lines").cast("bigint").alias("n_lines"), F.when(F.col("gone").isNull(), 0).otherwise(F.size("gone")).cast("bigint").alias("n_removed"), kept.alias("kept_text"))
    out = out.withColumn("kept_sha256", F.sha2("kept_text", 256))
    return out.select("doc_id", "n_lines", "n_removed", "kept_sha256", *(["kept_text"] if with_text else []))
