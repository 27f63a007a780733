"""Operator 9, document fingerprints: a homomorphic multiset hash. DataFrame functions only.

A paragraph (a line) hashes to wide vectors; a text's fingerprint is their sum over its paragraphs, lane by lane, modulo powers of two. Sums know no order, and a paragraph is inserted or deleted by adding or subtracting its vectors (`inserted`, `deleted`), without the rest of the text. There are two vectors. Six lanes modulo 2^32 of the hashes of lines decide equality. 2 x 63 lanes modulo 2^20 count, for each bit of a hash, in how many sentences it is set: such counts are inner products with random signs, so the cosine of two texts' counts estimates that of their multisets of sentences."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rulediv.llm.shared import written

LINE_SEEDS = (1, 2, 3)
SENTENCE_SEEDS = (11, 12)
LOW_32 = 0xFFFFFFFF
LOW_20 = 0xFFFFF
#: Three counters of 20 bits in a long, each with a free bit above it, so that a sum can't reach the next before it is cut.
COUNTER_STARTS = 0x1 | 0x1 << 21 | 0x1 << 42
COUNTER_BITS = LOW_20 | LOW_20 << 21 | LOW_20 << 42
SHIFTS = 21
#: The free bits above the counters; set before a subtraction, they keep it from borrowing from the next counter.
COUNTER_GUARDS = 0x1 << 20 | 0x1 << 41 | 0x1 << 62
SENTENCE = r"[.!?]+\s*"
ROWS_PER_BUCKET = 512
#: Ids are cut into at most so many parts, and each part into as many buckets: 2^20 buckets, of which a row of two numbers each is broadcast.
MOST_PARTS = 1 << 10


def _sql_text(pattern: str) -> str:
    return "'" + pattern.replace("\\", "\\\\").replace("'", "\\'") + "'"


def line_sums(text: str) -> Column:
    """Sums modulo 2^32 of hashes of a column's lines: two lanes for each seeded 64-bit hash."""
    lanes = []
    for seed in LINE_SEEDS:
        hashes = f"transform(split({text}, '\\n'), p -> xxhash64({seed}, p))"
        lanes.append(f"aggregate({hashes}, array(0L, 0L), (a, h) -> array((a[0] + (h & {LOW_32}L)) & {LOW_32}L, (a[1] + shiftrightunsigned(h, 32)) & {LOW_32}L))")
    return F.expr(f"concat({', '.join(lanes)})")


def sentence_sums(text: str) -> Column:
    """Counters of the set bits of hashes of a column's sentences, three to a long; the number of sentences last. A sentence ends with its line, so sums over a text's lines are sums over the text; empty ones don't count."""
    pieces = f"flatten(transform(split({text}, '\\n'), l -> filter(split(l, {_sql_text(SENTENCE)}), p -> p <> '')))"
    sums = [
        f"aggregate(transform({pieces}, p -> xxhash64({seed}, p)), array_repeat(0L, {SHIFTS}), (sums, h) -> transform(sums, (a, i) -> (a + (shiftrightunsigned(h, i) & {COUNTER_STARTS}L)) & {COUNTER_BITS}L))"
        for seed in SENTENCE_SEEDS
    ]
    return F.expr(f"concat({', '.join(sums)}, array(cast(size({pieces}) as bigint)))")


def combine(left: str, right: str, sign: int = 1) -> Column:
    """`line_sums` vectors of a text with another's lines inserted (sign 1) or deleted (sign -1)."""
    return F.expr(f"zip_with({left}, {right}, (a, b) -> (a + {sign} * b) & {LOW_32}L)")


def as_text(lines: str, sentences: str) -> Column:
    """A fingerprint's lanes in hexadecimal: 8 digits for a line lane, 16 for three sentence lanes."""
    return F.expr(f"lower(concat(array_join(transform({lines}, x -> lpad(hex(x), 8, '0')), ''), '-', array_join(transform({sentences}, x -> lpad(hex(x), 16, '0')), '')))")


def _longs(text: str, width: int) -> str:
    """The numbers of so many hexadecimal digits each in a string."""
    return f"transform(sequence(1, length({text}), {width}), i -> cast(conv(substring({text}, i, {width}), 16, -10) as bigint))"


def _changed(fingerprint: str, paragraphs: str, sign: int) -> Column:
    lines, sentences = F.expr(_longs(f"split_part({fingerprint}, '-', 1)", 8)), F.expr(_longs(f"split_part({fingerprint}, '-', 2)", 16))
    packed = F.struct(lines.alias("l"), sentences.alias("s"), line_sums(paragraphs).alias("pl"), sentence_sums(paragraphs).alias("ps"))
    joined = F.transform(F.array(packed), lambda x: F.struct(F.zip_with(x["l"], x["pl"], lambda a, b: (a + sign * b).bitwiseAND(LOW_32)).alias("l"), x["s"].alias("s"), x["ps"].alias("ps")))[0]
    counters = lambda a, b: ((a + b) if sign > 0 else (a.bitwiseOR(F.lit(COUNTER_GUARDS)) - b)).bitwiseAND(F.lit(COUNTER_BITS))
    both = F.transform(F.arrays_zip(joined["s"].alias("a"), joined["ps"].alias("b")), lambda x, i: F.when(i == 2 * SHIFTS, x["a"] + sign * x["b"]).otherwise(counters(x["a"], x["b"])))
    hexed = lambda column, width: F.array_join(F.transform(column, lambda x: F.lpad(F.hex(x), width, "0")), "")
    return F.lower(F.concat(hexed(joined["l"], 8), F.lit("-"), hexed(both, 16)))


def inserted(fingerprint: str, paragraphs: str) -> Column:
    """The fingerprint string of a text into which whole lines (a column of text) are put, anywhere."""
    return _changed(fingerprint, paragraphs, 1)


def deleted(fingerprint: str, paragraphs: str) -> Column:
    """The fingerprint string of a text from which whole lines that it has are taken, wherever they are."""
    return _changed(fingerprint, paragraphs, -1)


def _products(a: str, b: str) -> str:
    lanes = 2 * SHIFTS
    signed = lambda v, shift: f"(element_at({v}, -1) - 2D * (shiftrightunsigned({v}[i], {shift}) & {LOW_20}L))"
    terms = " + ".join(f"{signed(a, s)} * {signed(b, s)}" for s in (0, 21, 42))
    return f"aggregate(sequence(0, {lanes - 1}), 0D, (total, i) -> total + {terms})"


def likeness(a: str, b: str) -> Column:
    """Cosine of two `sentence_sums`, at least 0; 1 for equal ones."""
    return F.expr(f"CASE WHEN {a} = {b} THEN 1D WHEN {a} IS NULL OR {b} IS NULL THEN 0D ELSE least(1D, greatest(0D, coalesce(try_divide({_products(a, b)}, sqrt({_products(a, a)}) * sqrt({_products(b, b)})), 0D))) END")


def _place(cuts: Column, value: Column, steps: int) -> Column:
    """How many of an ascending array's values are at most a value, by halving."""
    halves = F.array(*(F.lit(1 << k) for k in reversed(range(steps))))
    return F.when(cuts.isNull(), F.lit(0)).otherwise(F.aggregate(halves, F.lit(0), lambda at, step: F.when((at + step <= F.size(cuts)) & (F.get(cuts, at + step - 1) <= value), at + step).otherwise(at)))


def _placed(rows: DataFrame) -> DataFrame:
    """The rows with a bucket of neighbouring ids, of some 512 rows each (more beyond 5 x 10^8 rows). A bucket's first id is also put, as a ghost, at the end of the bucket before it (the first bucket's at the end of the last), so each row meets its successor within its bucket.

    Buckets come from quantiles of the ids, and quantiles of each part between them, so they are alike in size wherever the ids lie. Rows without an id have no place in the order: each is in a bucket by its hash, without a ghost."""
    ids = rows.where("doc_id IS NOT NULL").select(F.col("doc_id").cast("long").alias("doc_id"))
    parts = min(MOST_PARTS, max(1, math.ceil(math.sqrt(ids.count() / ROWS_PER_BUCKET))))
    steps, shares = parts.bit_length(), [i / parts for i in range(1, parts)]
    quantiles = lambda c: F.array_distinct(F.approx_percentile(c, shares, 10 * parts)) if shares else F.expr("CAST(NULL AS ARRAY<BIGINT>)")
    outer = ids.agg(quantiles("doc_id").alias("outer"))
    part = lambda frame: frame.crossJoin(F.broadcast(outer)).withColumn("part", _place(F.col("outer"), F.col("doc_id"), steps)).drop("outer")
    inner = written(part(ids).groupBy("part").agg(quantiles("doc_id").alias("inner")), "id-cuts")
    # One row of an array, and at most MOST_PARTS rows of an array of as many numbers: 8 MB.
    bucketed = lambda frame: part(frame).join(F.broadcast(inner), "part").withColumn("bucket", F.col("part") * parts + _place(F.col("inner"), F.col("doc_id"), steps)).drop("part", "inner")
    firsts = bucketed(ids).groupBy("bucket").agg(F.min("doc_id").alias("doc_id"))
    order = Window.orderBy("bucket")
    # The only window without a key: two numbers a bucket.
    before = written(firsts.select("doc_id", F.coalesce(F.lag("bucket").over(order), F.max("bucket").over(order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))).alias("before")), "id-buckets")
    known = bucketed(rows.where("doc_id IS NOT NULL")).join(F.broadcast(before), "doc_id", "left")
    put = known.withColumn("at", F.explode(F.when(F.col("before").isNull(), F.array(F.struct("bucket", F.lit(False).alias("ghost")))).otherwise(F.array(F.struct("bucket", F.lit(False).alias("ghost")), F.struct(F.col("before").alias("bucket"), F.lit(True).alias("ghost"))))))
    outside = rows.where("doc_id IS NULL").withColumn("at", F.struct((-1 - F.pmod(F.xxhash64("text"), F.lit(1 << 20))).cast("int").alias("bucket"), F.lit(False).alias("ghost")))
    return put.drop("bucket", "before").unionByName(outside).select("*", "at.bucket", "at.ghost").drop("at")


def fingerprint_documents(docs: DataFrame) -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next of every row.

    Nulls: a null text is an empty one. Rows without an id are outside the order: their next text is empty, and they are nobody's next. Rows that repeat an id follow each other by text, and lie in one bucket. One row is its own successor. Equal texts have equal fingerprints, and so have texts of the same lines in another order with the same sentences. An empty table gives no row. Other columns are not read.
    Texts are exchanged once, by buckets of neighbouring ids; their own fingerprints are computed before that."""
    texts = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    own = _placed(texts.select("doc_id", "text", line_sums("text").alias("lines"), sentence_sums("text").alias("sentences")))
    here = Window.partitionBy("bucket").orderBy("ghost", "doc_id", "text")
    after = lambda c: F.when(F.col("doc_id").isNotNull(), F.lead(c).over(here))
    met = own.select("doc_id", "text", "lines", "sentences", "ghost", after("text").alias("next_text"), after("sentences").alias("next_sentences"))
    edited = F.concat(F.expr("substring(text, 1, cast(length(text) - length(text) div 2 as int))"), F.expr("substring(coalesce(next_text, ''), 1, cast(length(text) div 2 as int))"))
    rows = met.where(~F.col("ghost")).select("doc_id", F.length("text").cast("long").alias("n_chars"), "lines", "sentences", "next_sentences", edited.alias("edited"))
    summed = rows.select("*", line_sums("edited").alias("edited_lines"), sentence_sums("edited").alias("edited_sentences"))
    return summed.select("doc_id", "n_chars", F.sha2("edited", 256).alias("edited_sha256"), as_text("lines", "sentences").alias("fingerprint"), as_text("edited_lines", "edited_sentences").alias("edited_fingerprint"), likeness("sentences", "edited_sentences").alias("near_edited"), likeness("sentences", "next_sentences").alias("near_next"))
