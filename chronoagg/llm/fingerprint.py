"""Operator 10: order-sensitive document fingerprints (Order MinHash), in DataFrame functions only.

The k-mers of a text are its runs of K words (a shorter text is one k-mer). The i-th occurrence of a
k-mer is told from the others by its number, and each (k-mer, number) has a hash. The hash also deals
it to one of BINS bins. In each bin the PICK least are taken and put back in text order; a hash of
their tuple is the bin's component. So a component stays only if the same k-mers are the
least ones and stand in the same order: its chance follows edit distance, where plain MinHash is blind to order.

All of it is done in arrays of 64-bit numbers, sorted twice: once to number occurrences (k-mer hash,
position), once to find the least of each bin (bin, hash, position). In a long text only hashes
under a bound that leaves about MANY k-mers are sorted the second time; should a bin then have too
few, all are.

likeness = equal components / bins that are not empty in both; 1 when both texts have no words.

The edited text of a document takes its second half from the next document's first half. Next means
descending doc_id, over all rows: rows are cut at quantiles of doc_id, each cut is one window, and the
first row of a cut is also put at the end of the cut before it. A text moves once and nothing is sorted in one task.

Cases: a null text is empty; texts without words have components "-"; ties of doc_id go by text; null
ids come last; equal texts have equal fingerprints; a table of one row follows itself; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from chronoagg.llm.common import plan_bytes, stored

K, BINS, PICK, MANY, CUT_BYTES, MOST_CUTS = 3, 64, 2, 1280, 1 << 20, 4096
# Bits: position 28, hash in a bin 29, bin 6; hash of a k-mer 35.
POS, HASH = 28, 29


def components(words: str) -> str:
    """SQL of the fingerprint (array<string> of BINS components) of an array of words."""
    top = POS + HASH
    low, hashed = f"{(1 << POS) - 1}L", f"{(1 << HASH) - 1}L"

    def let(value, name, body):
        return f"transform(array({value}), {name} -> {body})[0]"

    def up(x, n):
        return f"shiftleft({x}, {n})"

    def down(x, n):
        return f"shiftright({x}, {n})"

    kmers = f"transform(sequence(1, greatest(size(w) - {K - 1}, 1)), i -> {up(f'(xxhash64(slice(w, i, {K})) & {(1 << 35) - 1}L)', POS)} | i)"
    # Least index in a whose value is not under x's k-mer at position 0, by halving.
    middle, start = "(s.l + s.h) div 2", up(down("x", POS), POS)
    halved = f"if(a[cast({middle} as int)] < {start}, named_struct('l', {middle} + 1, 'h', s.h), named_struct('l', s.l, 'h', {middle}))"
    first = f"aggregate(sequence(1, cast(2 + log2(size(a) + 1) as int)), named_struct('l', 0L, 'h', cast(j as bigint)), (s, y) -> if(s.l >= s.h, s, {halved}), s -> s.l)"
    number = f"if(j = 0 or {down('a[j - 1]', POS)} <> {down('x', POS)}, 0L, j - {first})"
    dealt = f"transform(a, (x, j) -> {up(f'(xxhash64({down("x", POS)}, {number}) & {(BINS << HASH) - 1}L)', POS)} | (x & {low}))"

    # A value holds, from the high bits down: bin, hash, position.
    def nth(name, n):
        """In a sorted array: x is the n-th of its bin or a later one."""
        return f"i >= {n - 1} and {down(f'{name}[i - {n - 1}]', top)} = {down('x', top)}" if n > 1 else "true"

    few = f"filter(v, x -> ({down('x', POS)} & {hashed}) < cast({float(1 << HASH)}D * {MANY} / size(v) as bigint))"
    full = f"size(filter(f, (x, i) -> {nth('f', PICK)} and not ({nth('f', PICK + 1)}))) = {BINS}"
    enough = f"if(size(v) <= {MANY}, sort_array(v), {let(f'sort_array({few})', 'f', f'if({full}, f, sort_array(v))')})"
    least = f"filter(s, (x, i) -> not ({nth('s', PICK + 1)}))"
    own = f"filter(p, x -> {down('x', top)} = b)"
    by_place = f"sort_array(transform({own}, x -> {up(f'(x & {low})', HASH)} | ({down('x', POS)} & {hashed})))"
    one = let(f"transform({by_place}, x -> x & {hashed})", "t", "if(size(t) = 0, '-', substr(lower(hex(xxhash64(t))), 1, 8))")
    parts = f"transform(sequence(0L, {BINS - 1}L), b -> {one})"
    body = let(f"sort_array({kmers})", "a", let(dealt, "v", let(enough, "s", let(least, "p", parts))))
    return f"if(size({words}) = 0, array_repeat('-', {BINS}), {let(words, 'w', body)})"


def words(text: str) -> str:
    return f"filter(split({text}, '[\\\\x20\\\\x09-\\\\x0D]+'), x -> x <> '')"


def likeness(a: str, b: str) -> str:
    same = f"aggregate(zip_with({a}, {b}, (x, y) -> if(x = y and x <> '-', 1, 0)), 0, (s, x) -> s + x)"
    some = f"aggregate(zip_with({a}, {b}, (x, y) -> if(x = '-' and y = '-', 0, 1)), 0, (s, x) -> s + x)"
    return f"if({some} = 0, 1.0D, cast({same} as double) / {some})"


def in_cuts(docs: DataFrame, size: int) -> DataFrame:
    """(doc_id, _t, _cut, _extra): text without nulls; _cut rises with doc_id.

    Each cut also gets, as an extra row, the first row of the cut that follows it in descending order.
    size: bytes that decide how many cuts are made.
    """
    n = int(min(MOST_CUTS, 1 + size // CUT_BYTES))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("_t"))
    cuts = rows.select("doc_id").filter("doc_id is not null").stat.approxQuantile("doc_id", [i / n for i in range(1, n)], 0.2 / n) if n > 1 else []
    at = F.array(*(F.lit(int(c)) for c in sorted(set(cuts)))) if cuts else None
    cut = F.lit(0) if at is None else F.when(F.col("doc_id").isNull(), 0).otherwise(F.size(F.filter(at, lambda c: c <= F.col("doc_id"))))
    rows = rows.withColumn("_cut", cut.cast("int"))
    # One row a cut, MOST_CUTS at most.
    heads = rows.groupBy("_cut").agg(F.max(F.struct("doc_id", F.xxhash64("_t").alias("x"))).alias("m"))
    every = heads.agg(F.sort_array(F.collect_list(F.struct("_cut", "m"))).alias("o"))
    follow = every.select(F.posexplode("o").alias("i", "c"), "o").select(F.col("c._cut").alias("_from"), F.expr("if(i = 0, o[size(o) - 1], o[i - 1]).m").alias("m"))
    follow = stored(follow.select("_from", F.col("m.doc_id").alias("_id"), F.col("m.x").alias("_x")), "heads")
    extra = rows.join(F.broadcast(follow), F.col("doc_id").eqNullSafe(F.col("_id")) & (F.xxhash64("_t") == F.col("_x")))
    return rows.withColumn("_extra", F.lit(0)).union(extra.select("doc_id", "_t", F.col("_from").alias("_cut"), F.lit(1).alias("_extra")))


def with_next(rows: DataFrame) -> DataFrame:
    """Each row with the struct _n (_t, _f) of the next one; the last has the first's."""
    order = [F.col("_extra"), F.col("doc_id").desc_nulls_last(), F.xxhash64("_t").desc(), F.col("_t").desc()]
    w = Window.partitionBy("_cut").orderBy(*order)
    return rows.withColumn("_n", F.lead(F.struct("_t", "_f")).over(w)).filter("_extra = 0")


def fingerprinted(rows: DataFrame, text: str, out: str) -> DataFrame:
    return rows.withColumn("_w", F.expr(words(text))).withColumn(out, F.expr(components("_w"))).drop("_w")


def fingerprint_report(docs: DataFrame) -> DataFrame:
    """Per document: doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next."""
    rows = with_next(fingerprinted(in_cuts(docs, plan_bytes(docs)), "_t", "_f"))
    half = F.floor(F.length("_t") / 2).cast("int")
    rows = rows.withColumn("_e", F.concat(F.substr("_t", F.lit(1), F.length("_t") - half), F.substr("_n._t", F.lit(1), half)))
    rows = fingerprinted(rows, "_e", "_ef")
    return rows.select(
        "doc_id", F.length("_t").cast("long").alias("n_chars"), F.sha2("_e", 256).alias("edited_sha256"),
        F.array_join("_f", "").alias("fingerprint"), F.array_join("_ef", "").alias("edited_fingerprint"),
        F.expr(likeness("_f", "_ef")).alias("near_edited"), F.expr(likeness("_f", "_n._f")).alias("near_next"),
    )
