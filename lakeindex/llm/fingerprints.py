"""Document fingerprints by a homomorphic multiset hash, in DataFrame functions alone."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: Documents a range of ids holds about, and ranges at most.
RANGE, RANGES = 1000, 65_536
#: Words of a paragraph's wide vector: 60 bits each of its SHA-512.
WIDE = 8
#: One 64-bit hash feeds fifteen pairs of words; a pair holds four counters of 30 bits each, more than any text has pieces.
_WORDS, _STEP, _LANE = 15, 15, 30
#: A pair's first word adds all four counters 15 bits apart, its second one the odd two 30 bits apart.
_SPREAD = sum(1 << _STEP * i for i in range(4))
_ODD = 1 | 1 << _LANE
_RING, _COUNT = (1 << 60) - 1, (1 << _LANE) - 1
#: Bits that are counted of each piece.
LANES = 2 * 4 * _WORDS
#: Words before the counters: paragraphs, pieces, and the wide vector.
_HEAD = 2 + WIDE


def paragraphs(text: Column) -> Column:
    """A text's multiset: its paragraphs, which end at line feeds, trimmed, without blank ones."""
    return F.filter(F.transform(F.split(text, "\n"), lambda p: F.trim(p)), lambda p: p != "")


def pieces(paragraph: Column) -> Column:
    """The sentences of a paragraph (or of several, as no sentence goes beyond a line feed), trimmed, without blank ones."""
    found = F.regexp_extract_all(paragraph, F.lit(r"[^\n.!?]+[.!?]*|[.!?]+"), F.lit(0))
    return F.filter(F.transform(found, lambda p: F.trim(p)), lambda p: p != "")


def vector(text: Column) -> Column:
    """The fingerprint as 70 longs: the counts of paragraphs and pieces, eight wide sums and sixty of counters, modulo 2^60.

    A paragraph is hashed to a wide vector, and the vectors of all paragraphs are added, so their order does not matter and
    paragraphs can be put in or taken out by adding or subtracting (``combine``). Eight words of a paragraph's vector are
    its SHA-512, cut up, so that they are independent of each other: they tell multisets apart. The sixty others
    tell how alike multisets are, also where paragraphs differ in part: they count, for each of 120 hash bits, the pieces
    of the paragraph that have it. Counters of the first thirty words run over into their neighbours beyond 32,767 pieces;
    with the odd counters, which the last thirty hold apart, every counter is known modulo 2^30 (``counts``). A text of
    Spark's has fewer pieces than that, as each but the last takes two bytes at least.
    """
    zero = F.lit(0).cast("long")

    def wide(digests: Column, i: int) -> Column:
        return F.aggregate(digests, zero, lambda a, d: (a + F.conv(F.substring(d, 16 * i + 1, 15), 16, 10).cast("long")).bitwiseAND(F.lit(_RING)))

    def counters(hashes: Column, side: str, first: int, mask: int) -> Column:
        def word(j: Column) -> Column:
            return F.aggregate(hashes, zero, lambda a, p: (a + F.call_function("shiftrightunsigned", p[side], j).bitwiseAND(F.lit(mask))).bitwiseAND(F.lit(_RING)))

        return F.transform(F.sequence(F.lit(first), F.lit(first + _WORDS - 1)), word)

    def of(hashed: Column) -> Column:
        digests, pairs = hashed["digests"], hashed["pairs"]
        head = F.array(F.size(digests).cast("long"), F.size(pairs).cast("long"), *(wide(digests, i) for i in range(WIDE)))
        return F.concat(head, *(counters(pairs, side, first, mask) for first, mask in ((0, _SPREAD), (_STEP, _ODD)) for side in ("x", "y")))

    digests = F.transform(paragraphs(text), lambda p: F.sha2(p, 512))
    pairs = F.transform(pieces(text), lambda p: F.struct(F.xxhash64(F.lit(1), p).alias("x"), F.xxhash64(F.lit(2), p).alias("y")))
    return F.element_at(F.transform(F.array(F.struct(digests.alias("digests"), pairs.alias("pairs"))), of), 1)


def combine(a: Column, b: Column, sign: int = 1) -> Column:
    """The fingerprint vector of a multiset with the pieces of another put in (or, with -1, taken out)."""
    return F.zip_with(a, b, lambda x, y: (x + sign * y).bitwiseAND(F.lit(_RING)))


def text_of(v: Column) -> Column:
    """A fingerprint vector as hexadecimal text."""
    return F.array_join(F.transform(v, lambda x: F.lpad(F.lower(F.hex(x)), 15, "0")), "")


def counts(v: Column) -> Column:
    """The 120 counters of a fingerprint vector, four for each of its thirty pairs of words."""

    def four(both: Column, odd: Column) -> Column:
        even = (both - F.shiftleft(odd, _STEP)).bitwiseAND(F.lit(_RING))
        return F.array(*(F.shiftright(w, shift).bitwiseAND(F.lit(_COUNT)) for shift in (0, _LANE) for w in (even, odd)))

    return F.flatten(F.zip_with(F.slice(v, _HEAD + 1, 2 * _WORDS), F.slice(v, _HEAD + 1 + 2 * _WORDS, 2 * _WORDS), four))


def likeness(a: Column, b: Column) -> Column:
    """0 to 1: twice the estimated common mass of two multisets over the sum of their own; 1 for equal fingerprints."""

    def dot(p: Column, n: Column, q: Column, m: Column) -> Column:
        return F.aggregate(F.zip_with(p, q, lambda x, y: (2 * x.cast("double") - n) * (2 * y.cast("double") - m)), F.lit(0.0), lambda s, x: s + x)

    def ratio(s: Column) -> Column:
        own = s["aa"] + s["bb"]
        return F.when(own > 0, F.greatest(F.lit(0.0), F.least(F.lit(1.0), 2 * s["ab"] / own))).otherwise(0.0)

    n, m = F.get(a, 1).cast("double"), F.get(b, 1).cast("double")
    c = F.struct(counts(a).alias("a"), counts(b).alias("b"))
    parts = F.transform(F.array(c), lambda c: F.struct(dot(c["a"], n, c["b"], m).alias("ab"), dot(c["a"], n, c["a"], n).alias("aa"), dot(c["b"], m, c["b"], m).alias("bb")))
    return F.when(a == b, 1.0).otherwise(F.element_at(F.transform(parts, ratio), 1))


def with_next(docs: DataFrame) -> DataFrame:
    """``doc_id, text, v`` of each document with ``next_text``, ``next_v`` of the next one by id; the last one's is the first.

    Documents are dealt by quantiles of the id, at most ``RANGES`` of about ``RANGE`` each, and each range's first
    document also joins the range before it as a guard. Texts move once. Null ids stand last, ties go by a hash. A range
    that holds many rows of one id, or of none, is parted by that hash, and its repeated rows move as one.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    n = rows.select(F.count("*").alias("n")).first()["n"]
    parts = min(RANGES, max(1, n // RANGE))
    cuts = []
    if parts > 1:
        shares = [i / parts for i in range(1, parts)]
        found = rows.agg(F.percentile_approx("doc_id", shares, F.lit(max(10_000, 4 * parts))).alias("q")).first()["q"]
        cuts = sorted(set(found or []))
    steps = [1 << i for i in reversed(range(len(cuts).bit_length()))]

    def range_of(c: Column) -> Column:
        if not cuts:
            return F.when(c.isNull(), 1).otherwise(0)
        bounds = F.array(*[F.lit(x).cast("long") for x in cuts])
        seek = F.aggregate(F.array(*map(F.lit, steps)), F.lit(0), lambda lo, s: F.when((lo + s <= len(cuts)) & (F.get(bounds, lo + s - 1) <= c), lo + s).otherwise(lo))
        return F.when(c.isNull(), len(cuts) + 1).otherwise(seek)

    ranged = rows.withColumn("r", range_of(F.col("doc_id"))).withColumn("h", F.xxhash64("text"))
    usual = max(RANGE, n // parts)
    ranges = rows.groupBy(range_of(F.col("doc_id")).alias("r")).agg(F.min("doc_id").alias("lo"), F.count("*").alias("n")).collect()
    sizes = docs.sparkSession.createDataFrame([(x["r"], x["lo"], x["n"] // usual if x["n"] > 4 * usual else 0) for x in ranges], "r0 int, lo0 long, subs long")
    share = F.shiftrightunsigned(F.col("h").bitwiseXOR(F.lit(-(1 << 63))), 40)  # in the order of the hash
    sub = F.when(F.col("subs") == 0, 0).when(F.col("doc_id").eqNullSafe(F.col("lo0")), F.expr("1 + (share * subs) div 16777216L")).otherwise(F.col("subs") + 2)
    every = ranged.withColumn("share", share).join(F.broadcast(sizes), F.col("r") == F.col("r0")).withColumn("sub", sub.cast("long")).select("doc_id", "text", "h", "r", "sub")
    alone = every.where("sub = 0").withColumn("n", F.lit(1).cast("long"))
    if any(x["n"] > 4 * usual for x in ranges):
        alone = alone.unionByName(every.where("sub > 0").groupBy("doc_id", "text", "h", "r", "sub").agg(F.count("*").alias("n")))

    starts = every.groupBy("r", "sub").agg(F.min(F.struct("doc_id", "h")).alias("lo")).collect()  # a row a part of a range
    used = sorted((x["r"], x["sub"]) for x in starts)
    previous = {k: used[i - 1] for i, k in enumerate(used)}
    heads = [(x["r"], x["sub"], x["lo"]["doc_id"], x["lo"]["h"], *previous[x["r"], x["sub"]]) for x in starts]
    first = docs.sparkSession.createDataFrame(heads, "r1 int, sub1 long, lo long, h1 long, previous int, previous_sub long")
    same = (F.col("r") == F.col("r1")) & (F.col("sub") == F.col("sub1")) & F.col("doc_id").eqNullSafe(F.col("lo")) & (F.col("h") == F.col("h1"))
    guards = every.join(F.broadcast(first), same).groupBy("r1", "sub1", "previous", "previous_sub", "doc_id", "h").agg(F.min("text").alias("text"))
    guards = guards.select("doc_id", "text", "h", F.col("previous").alias("r"), F.col("previous_sub").alias("sub"), F.lit(1).cast("long").alias("n"), F.lit(1).alias("guard"))
    placed = alone.withColumn("guard", F.lit(0)).unionByName(guards).withColumn("v", vector(F.col("text")))
    order = Window.partitionBy("r", "sub").orderBy("guard", F.col("doc_id").asc_nulls_last(), "h", "text")
    after = placed.select("doc_id", "text", "v", "guard", "n", F.lead("text").over(order).alias("next_text"), F.lead("v").over(order).alias("next_v")).where("guard = 0")
    # of a row that repeats, all but one are followed by themselves
    blocks = after.withColumn("b", F.explode(F.expr("sequence(0L, (n - 1) div 4096L)")))
    each = blocks.withColumn("i", F.explode(F.expr("sequence(b * 4096L, least(n - 1, b * 4096L + 4095L))")))
    return each.select("doc_id", "text", "v", F.when(F.col("i") == 0, F.col("next_text")).otherwise(F.col("text")).alias("next_text"), F.when(F.col("i") == 0, F.col("next_v")).otherwise(F.col("v")).alias("next_v"))


def fingerprint_documents(docs: DataFrame) -> DataFrame:
    """Fingerprints of documents (``doc_id``, ``text``; other columns are ignored) and of their edited texts.

    The edited text has its last floor(n / 2) code points replaced by as many from the start of the next document (or
    all of it). Returns a row for each row: ``doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint,
    near_edited, near_next``. A null text is empty; a text without pieces has the zero fingerprint, which is like
    nothing but itself. Equal texts have equal fingerprints, and so have texts whose paragraphs stand in another order.
    """
    n = F.length("text").cast("long")
    half = F.floor(n / 2).cast("int")
    edited = F.concat(F.substring(F.col("text"), F.lit(1), (n - half).cast("int")), F.substring(F.col("next_text"), F.lit(1), half))
    both = with_next(docs).select("doc_id", n.alias("n_chars"), "v", "next_v", edited.alias("edited"))
    both = both.select("doc_id", "n_chars", "v", "next_v", F.sha2("edited", 256).alias("edited_sha256"), vector(F.col("edited")).alias("e"))
    return both.select("doc_id", "n_chars", "edited_sha256", text_of(F.col("v")).alias("fingerprint"), text_of(F.col("e")).alias("edited_fingerprint"), likeness(F.col("v"), F.col("e")).alias("near_edited"), likeness(F.col("v"), F.col("next_v")).alias("near_next"))
