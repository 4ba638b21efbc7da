"""Line dedup by a segment-partition edit join, in DataFrame functions only.

Equal lines meet by hash. For lines within ``edits`` edits, each distinct line is cut
into edits + 1 segments, one of which any near line must contain unchanged, at a place
that the lengths and the segment's number confine. Segments and the substrings that may
match them meet on one hash of (length, number, substring). Only keys under which two
different lines meet go on; of a pair, what both lines begin and end with alike is cut
off, and the rest is verified by a banded bit-parallel edit distance in higher-order
functions, a step of a few bit operations for each character.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from skeletoncc.llm.store import materialize

HOT_SHARE = 10_000
LONGEST_BAND = 20
#: letters whose counts are compared before a pair is made
LETTERS = "etaonisrhdlu "


def placements(edits: int) -> list[tuple[int, int, int, int]]:
    """(shorter, i, shift, probe): a line's own segments, and where segments of lines shorter by up to ``edits`` may lie in it.

    Its own segments also stand for the unmoved ones of lines as long as itself.
    """
    out = [(0, i, 0, 0) for i in range(edits + 1)]
    for shorter in range(edits + 1):
        for i in range(edits + 1):
            # what lies before segment i takes at most i edits, what lies after it the rest
            out += [(shorter, i, shift, 1) for shift in range(max(-i, shorter - (edits - i)), min(i, shorter + (edits - i)) + 1) if shorter or shift]
    return out


def keyed_parts(lines: DataFrame, edits: int) -> DataFrame:
    """(key, id): one row per segment and per substring that can match one; the id's last bit says whether it probes.

    Of edits + 1 segments the last ones take the remainder of the length. The key is a
    hash of the segmented line's length, the segment's number and the characters.
    """
    places = F.array(*[F.struct(*[F.lit(x).alias(n) for n, x in zip(("shorter", "i", "shift", "probe"), place, strict=True)]) for place in placements(edits)])
    flat = lines.select("h1", "line", F.length("line").alias("size"), F.explode(places).alias("x")).select("h1", "line", (F.col("size") - F.col("x.shorter")).alias("n"), "x.i", "x.shift", "x.probe")
    base, plain = F.expr(f"n div {edits + 1}").cast("int"), edits + 1 - F.pmod("n", F.lit(edits + 1))
    start = base * F.col("i") + F.greatest(F.lit(0), F.col("i") - plain) + F.col("shift")
    part = F.substring("line", start + 1, base + (F.col("i") >= plain).cast("int"))
    return flat.select(F.xxhash64("n", "i", part).alias("key"), F.col("h1").bitwiseAND(-2).bitwiseOR(F.col("probe").cast("long")).alias("id"))


def once(value: Column, f) -> Column:
    """f of a value that is computed one time, however often f uses it."""
    return F.element_at(F.transform(F.array(value), f), 1)


#: powers of two above any line's length, for binary searches
POWERS = [1 << k for k in range(30, -1, -1)]


def common_start(a: Column, b: Column) -> Column:
    """Number of characters that two strings begin with alike, by binary search on substrings."""
    most = F.least(F.length(a), F.length(b))
    return F.aggregate(
        F.array(*[F.lit(w) for w in POWERS]), F.lit(0),
        lambda p, w: F.when((p + w <= most) & (F.substring(a, p + 1, w) == F.substring(b, p + 1, w)), p + w).otherwise(p))


def within_edits(a: Column, b: Column, edits: int) -> Column:
    """Whether two strings, a the longer, are within ``edits`` edits.

    A common start and a common end don't change the distance, so only the parts between
    them, read backwards, go through the band.
    """
    def rest(s: Column) -> Column:
        back = lambda x: F.reverse(F.substring(x, s["p"] + 1, F.length(x)))
        return once(F.struct(back(s["a"]).alias("a"), back(s["b"]).alias("b")), lambda t: once(F.struct(t["a"].alias("a"), t["b"].alias("b"), common_start(t["a"], t["b"]).alias("p")), letters))

    def letters(s: Column) -> Column:
        chars = lambda x: F.when(F.length(x) > s["p"], F.split(F.substring(x, s["p"] + 1, F.length(x)), "")).otherwise(F.array().cast("array<string>"))
        return once(F.struct(chars(s["a"]).alias("a"), chars(s["b"]).alias("b")), lambda t: banded_distance(t["a"], t["b"], edits) <= edits)

    return once(F.struct(a.alias("a"), b.alias("b")), lambda s: once(F.struct(s["a"].alias("a"), s["b"].alias("b"), common_start(s["a"], s["b"]).alias("p")), rest))


def banded_distance(a: Column, b: Column, edits: int) -> Column:
    """Edit distance of two arrays of characters, a the longer, if it is at most ``edits``; else more.

    The band of 2 * edits + 1 diagonals is one word of bits; a column of the matrix is a
    handful of bit operations. Differences are followed down the lowest diagonal and,
    past the end of ``a``, along its last row.
    """
    width = 2 * edits + 1
    full, top = (1 << width) - 1, 1 << (width - 1)
    m, n = F.size(a), F.size(b)

    def step(s: Column, j: Column) -> Column:
        x = F.element_at(b, j + 1)
        eq = F.lit(0)
        for k in range(width):  # bit k: row j - edits + k of the pattern
            row = j + (k - edits) + 1
            eq = eq + F.when((row >= 1) & (row <= m), F.when(F.get(a, row - 1) == x, 1 << k).otherwise(0)).otherwise(0)
        return F.struct(eq.alias("eq"), s["vp"].alias("vp"), s["vn"].alias("vn"), s["d"].alias("d"), j.alias("j"))

    def advance(s: Column) -> Column:
        # one function per line of the recurrence keeps every value computed once
        d0 = lambda s: (((s["eq"].bitwiseAND(s["vp"]) + s["vp"]).bitwiseXOR(s["vp"])).bitwiseOR(s["eq"]).bitwiseOR(s["vn"])).bitwiseAND(full)

        def with_d0(t: Column) -> Column:
            d = t["d0"]
            hp = t["s"]["vn"].bitwiseOR(full - d.bitwiseOR(t["s"]["vp"]))
            hn = d.bitwiseAND(t["s"]["vp"])
            return once(F.struct(d.alias("d0"), hp.alias("hp"), hn.alias("hn"), t["s"]["d"].alias("d"), t["s"]["j"].alias("j")), close)

        def close(t: Column) -> Column:
            x = F.shiftright(t["d0"], 1)
            below = m - 1 - t["j"] + edits  # bit of the pattern's last row in this column
            bit = lambda v: F.when(below >= 0, F.getbit(v, below).cast("int")).otherwise(0)
            down = F.when(t["d0"].bitwiseAND(top) == 0, 1).otherwise(0)
            gain = F.when(below >= width - 1, down).otherwise(bit(t["hp"]) - bit(t["hn"]))
            return F.struct(t["hn"].bitwiseOR(full - x.bitwiseOR(t["hp"])).bitwiseAND(full).alias("vp"), x.bitwiseAND(t["hp"]).alias("vn"), (t["d"] + gain).alias("d"))

        return once(F.struct(d0(s).alias("d0"), s.alias("s")), with_d0)

    start = F.struct(F.lit(full - ((1 << edits) - 1) if edits else full).cast("int").alias("vp"), F.lit(0).alias("vn"), F.lit(edits).alias("d"))
    folded = F.aggregate(F.sequence(F.lit(0), n - 1), start, lambda s, j: advance(step(s, j)))
    return F.when(n == 0, m).otherwise(folded["d"])


def long_lines(docs: DataFrame, min_exact: int) -> DataFrame:
    """(doc_id, row_key, ord, pos, line, h1, h2) of the lines that take part."""
    keyed = docs.where("doc_id is not null and text is not null").select("doc_id", F.xxhash64("doc_id", "text").alias("row_key"), F.posexplode(F.split("text", "\n")).alias("pos", "line"))
    ordered = (F.col("doc_id").cast("decimal(20,0)") * F.lit(2**31).cast("decimal(12,0)") + F.col("pos").cast("decimal(12,0)")).cast("decimal(38,0)")
    return keyed.where(F.length("line") >= min_exact).select("doc_id", "row_key", ordered.alias("ord"), "pos", "line", F.xxhash64("line").alias("h1"), F.xxhash64(F.lit("line"), "line").alias("h2"))


def near_lines(lines: DataFrame, firsts: DataFrame, edits: int, min_chars: int, broadcast_rows: int = 500_000) -> DataFrame:
    """(h1, h2) of distinct lines within ``edits`` edits of a line that first occurs earlier."""
    total = firsts.agg(F.sum("n")).first()[0] or 0
    # lines with over 1 / HOT_SHARE of all occurrences are fewer than HOT_SHARE: a bounded table
    hot = firsts.where(F.col("n") * HOT_SHARE > total).select("h1", "h2", F.col("first").alias("only"))
    once = lines.where(F.length("line") >= min_chars).join(F.broadcast(hot), ["h1", "h2"], "left").where(F.col("only").isNull() | (F.col("only") == F.col("ord")))
    parts = keyed_parts(once, edits).repartition("key")
    line_of = F.col("id").bitwiseAND(-2)
    live = parts.groupBy("key").agg(F.min(line_of).alias("a"), F.max(line_of).alias("b"), F.min(F.col("id").bitwiseAND(1)).alias("p")).where("a < b and p = 0").select("key")
    hits = materialize(parts.join(live, "key").distinct(), "hits")
    wanted = hits.select(line_of.alias("id")).distinct()
    if wanted.count() <= broadcast_rows:
        wanted = F.broadcast(wanted)
    counts = [(F.length("line") - F.length(F.translate("line", x, ""))).alias(f"c{k}") for k, x in enumerate(LETTERS)]
    text = lines.withColumn("id", F.col("h1").bitwiseAND(-2)).join(wanted, "id").groupBy("id", "h1", "h2", "line").agg(F.min("ord").alias("ord")).select("*", *counts)
    text = materialize(text, "lines")
    text = text.withColumn("size", F.length("line"))
    letters = ["size", *[f"c{k}" for k in range(len(LETTERS))]]
    known = hits.select("key", line_of.alias("id"), F.col("id").bitwiseAND(1).alias("probe")).join(text.select("id", "h1", "h2", *letters), "id")
    side = lambda most, tag: known.where(F.col("probe") <= most).select("key", *[F.col(c).alias(tag + c) for c in ("h1", "h2", *letters)])
    # an edit changes the letter counts by two at most in all, so most pairs end inside the join
    apart = reduce(lambda a, c: a + F.abs(F.col(f"r_{c}") - F.col(f"s_{c}")), letters[1:], F.lit(0))
    # lines of equal length find each other both ways; one way is enough
    other = (F.col("r_size") > F.col("s_size")) | ((F.col("r_size") == F.col("s_size")) & (F.struct("r_h1", "r_h2") > F.struct("s_h1", "s_h2")))
    r, s = side(1, "r_"), side(0, "s_").withColumnRenamed("key", "s_key")
    pairs = materialize(r.join(s, (F.col("key") == F.col("s_key")) & other & (apart <= 2 * edits)).select("r_h1", "r_h2", "s_h1", "s_h2").distinct(), "pairs")
    of = lambda tag: text.select(*[F.col(c).alias(f"{tag}_{c}") for c in ("h1", "h2", "line", "ord")])
    both = pairs.join(of("r"), ["r_h1", "r_h2"]).join(of("s"), ["s_h1", "s_h2"])
    close = both.where(within_edits(F.col("r_line"), F.col("s_line"), edits))
    later = F.when(F.col("r_ord") > F.col("s_ord"), F.struct(F.col("r_h1").alias("h1"), F.col("r_h2").alias("h2"))).when(F.col("r_ord") < F.col("s_ord"), F.struct(F.col("s_h1").alias("h1"), F.col("s_h2").alias("h2")))
    return close.select(later.alias("x")).where("x is not null").select("x.h1", "x.h2").distinct()


def drop_repeated_lines(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", edits: int = 2, min_exact: int = 10, min_chars: int = 32) -> DataFrame:
    """Every row of ``docs``, without the lines that repeat earlier ones.

    A line of ``min_exact`` characters or more goes if an equal line comes earlier (by
    doc_id, then place in the text), and one of ``min_chars`` or more also if a line
    within ``edits`` edits first occurs earlier than it does, whether or not that line
    stays. Shorter lines always stay. Adds n_lines and n_removed long and replaces the
    text. Null texts stay null, with no lines; rows with a null doc_id stay whole and
    remove nothing; rows that repeat a doc_id don't remove equal lines at equal places
    from each other. Columns named n_lines or n_removed are replaced, others are kept.
    """
    if not 0 <= edits <= LONGEST_BAND:
        raise ValueError(f"edits must be between 0 and {LONGEST_BAND}")
    plain = docs.drop("n_lines", "n_removed")
    slim = plain.select(F.col(f"`{doc_id}`").cast("long").alias("doc_id"), F.col(f"`{text}`").alias("text"))
    lines = long_lines(slim, min_exact)
    firsts = materialize(lines.groupBy("h1", "h2").agg(F.min("ord").alias("first"), F.count("*").alias("n")), "firsts")
    gone = F.col("ord") > F.col("first")
    known = firsts.select("h1", "h2", "first")
    if edits:
        near = near_lines(lines, firsts, edits, max(min_chars, edits + 1)).withColumn("near", F.lit(True))
        known = known.join(near, ["h1", "h2"], "left")
        gone = gone | F.coalesce("near", F.lit(False))
    removed = lines.select("doc_id", "row_key", "ord", "pos", "h1", "h2").join(known, ["h1", "h2"]).where(gone)
    per_row = removed.select("doc_id", "row_key", "pos").distinct().groupBy(F.col("doc_id").alias("_doc"), "row_key").agg(F.collect_list("pos").alias("_gone"))
    own = F.col(f"`{doc_id}`").cast("long")
    named = plain.withColumn("_own", own).withColumn("_key", F.when(own.isNotNull(), F.xxhash64(own, F.col(f"`{text}`"))).otherwise(0))
    joined = named.join(per_row, (F.col("_key") == F.col("row_key")) & (F.col("_own") == F.col("_doc")), "left").withColumn("_lines", F.split(F.col(f"`{text}`"), "\n"))
    # positions of lines that stay, by set difference
    stay = F.array_except(F.sequence(F.lit(0), F.size("_lines") - 1), "_gone")
    stay = F.when(F.col("_gone").isNull(), F.col(f"`{text}`")).otherwise(F.array_join(F.transform(stay, lambda i: F.get("_lines", i)), "\n"))
    return joined.select(
        *[stay.alias(c) if c == text else F.col(f"`{c}`") for c in plain.columns],
        F.when(F.col(f"`{text}`").isNull(), 0).otherwise(F.size("_lines")).cast("long").alias("n_lines"), F.coalesce(F.size("_gone"), F.lit(0)).cast("long").alias("n_removed"))


def op10_line_dedup(spark, sf_dir):
    """Lines removed from every document, and a digest of what stays."""
    cut = drop_repeated_lines(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
    return cut.select("doc_id", "n_lines", "n_removed", F.sha2(F.coalesce("text", F.lit("")).cast("binary"), 256).alias("kept_sha256"))
