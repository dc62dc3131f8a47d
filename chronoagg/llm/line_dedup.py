"""Operator 8: removal of repeated and nearly repeated lines, in DataFrame functions only.

Tokens of a line are the hashes of its five-word shingles (a shorter line is one token). Two lines match at
a Jaccard similarity of PERCENT in a hundred. Of lines that matches join, the first by (doc_id, line
number) stays and all later ones go.

1. Equal lines are one class, found by a hash of the line before anything is tokenised; only one line of
   a class goes on.
2. Narrowing. Two lines can only match if their prefixes (n + 1 - ceil(n * PERCENT / 100) tokens) share a token
   under whatever order of tokens all lines agree on. The first round takes the order of hashes: tokens that
   two prefixes hold are found by one count, and lines without such a token are done with. Each further
   round orders the tokens found so far last, so a prefix is made of rarer ones, and counts again.
3. Rarity. All tokens of the lines still left are counted, and each line's prefix is taken in the order of
   these counts.
4. Lines that share a prefix token meet, under the length filter, the positional filter (what two lines
   share is at most the lesser of their tokens from the met one on) and a filter of 256 bits (they differ in at
   least as many tokens as in bits). Each is first checked against one leader, in crowded tokens against
   some more; then all pairs left, in different components so far, are tried.
5. Matches are verified on whole token arrays.

Tables of tokens, of lines and of components are broadcast up to SEND rows and joined by a shuffle beyond. What orders
tokens may be cut at ORDER rows (the most frequent stay): any order gives the same matches.

Cases: null and empty texts have no lines with words; lines without words are never removed; a text's
rows that agree in doc_id are told apart by their text, and rows that agree in both keep the same lines; an
empty table gives no rows; columns other than doc_id and text pass through `dedup_lines` untouched.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from chronoagg.llm.common import kept, stored, stored_small
from chronoagg.llm.graph import components

K, PERCENT, SEND, ORDER = 5, 80, 1_000_000, 250_000
#: Leader rounds at most, and the pairs a row of crowded tokens from which one more is made.
LEADERS, CROWDED = 2, 10

#: White space of the contracts but for the line feed, and as much plain space.
_GAPS, _PLAIN = "'\\t\\u000b\\u000c\\r'", "'    '"
_HAS_GAP = " or ".join(f"contains(line, '{g}')" for g in ("\\t", "\\u000b", "\\u000c", "\\r"))
_LINE_WORDS = f"array_remove(split(case when {_HAS_GAP} then translate(line, {_GAPS}, {_PLAIN}) else line end, ' '), '')"
_SHINGLE = ", ".join(["x", *(f"get(w, i + {i})" for i in range(1, K))])
_TOKENS = f"case when size(w) < {K} then array(xxhash64(w)) else transform(slice(w, 1, greatest(size(w) - {K - 1}, 0)), (x, i) -> xxhash64({_SHINGLE})) end"
_OWN = "xxhash64(doc_id, t, i)"


def prefix_of(n: str) -> str:
    return f"cast({n} + 1 - ceil({n} * {PERCENT} / 100.0D - 1e-9) as int)"


def index_of(n: str) -> str:
    return f"cast({n} + 1 - ceil({n} * {2 * PERCENT} / {100 + PERCENT}.0D - 1e-9) as int)"


def has_words(line):
    return F.btrim(line, F.lit(" \t\v\f\r")) != ""


def lines_of(docs: DataFrame) -> DataFrame:
    """(doc_id, t, i, line, key) of lines that have words: t tells texts of one doc_id apart, i numbers lines from 0."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    # Outer: of an inner one the optimiser infers a filter on the array, for which texts are split twice.
    lines = rows.select("doc_id", F.xxhash64("text").alias("t"), F.posexplode_outer(F.split("text", "\n")).alias("i", "line"))
    return lines.filter(has_words(F.col("line"))).withColumn("key", F.xxhash64("line"))


def tokenised(lines: DataFrame) -> DataFrame:
    """Lines with their tokens `s` in hash order, their number n and the length k of a prefix."""
    w = lines.withColumn("w", F.expr(_LINE_WORDS)).drop("line")
    s = w.withColumn("s", F.expr(f"sort_array(array_distinct({_TOKENS}))")).drop("w")
    return s.withColumn("n", F.size("s")).withColumn("k", F.expr(prefix_of("n")))


def sent(df: DataFrame, n: int) -> DataFrame:
    """A table of n rows, to be broadcast if that is few."""
    return F.broadcast(df) if n <= SEND else df


def small(df: DataFrame, name: str) -> tuple[DataFrame, int]:
    """A result that is far smaller than what it comes from, stored, and its number of rows."""
    held = kept(df)
    n = held.count()
    out = stored(held.repartition(max(1, n // 200_000)), name)
    held.unpersist()
    return out, n


def repeated(docs: DataFrame) -> tuple[DataFrame, int]:
    """(key, at) of lines that occur more than once, at the first of them; and how many there are."""
    at = F.struct("doc_id", "t", "i")
    classes = lines_of(docs).groupBy("key").agg(F.min(at).alias("at"), F.count("*").alias("lines")).filter("lines > 1")
    return small(classes.select("key", "at"), "repeated")


def one_a_class(docs: DataFrame, classes: DataFrame, n: int) -> DataFrame:
    """Lines that are the first of their class; classes has n rows."""
    first = classes.select("key", F.xxhash64("at.doc_id", "at.t", "at.i").alias("a"))
    return lines_of(docs).join(sent(first, n), "key", "left").filter(f"a is null or {_OWN} = a").drop("a")


def narrowed(docs: DataFrame, classes: DataFrame, n: int) -> DataFrame:
    """(key, at, n, k, s) of the lines that may match another one, dealt by key."""
    base = kept(tokenised(one_a_class(docs, classes, n)).select("key", "doc_id", "t", "i", "n", "k", "s"))
    # Of two lines that match, the shorter one has a token of the other's prefix among its first q.
    first = base.select(F.expr(f"{index_of('n')} AS q"), F.posexplode(F.expr("slice(s, 1, k)")).alias("p", "h"))
    known, m = small(first.groupBy("h").agg(F.count("*").alias("x"), F.max(F.expr("p < q")).alias("f")).filter("x > 1 and f").select("h"), "known")
    heads = base.select("key", "n", "k", F.posexplode(F.expr("slice(s, 1, 2 * k)")).alias("p", "h")).join(sent(known, m), "h", "left_semi")
    met = heads.groupBy("key").agg(F.min("n").alias("n"), F.min("k").alias("k"), F.count("*").alias("c"), F.min("p").alias("p")).filter("p < k")
    state, left = small(met.select("key", F.expr("if(least(n, 2 * k) - c < k, -1, c) AS c")), "state")
    # Of the first k + c tokens at most c are known, so the others hold a prefix; lines that lack them (c < 0) post all tokens.
    rest = base.join(sent(state, left), "key").select("key", "c", F.explode(F.expr("if(c < 0, s, slice(s, 1, cast(k + c as int)))")).alias("h"))
    flagged = rest.join(sent(known.withColumn("x", F.lit(True)), m), "h", "left")
    posted = flagged.filter("c < 0 or x is null").select("key", "h")
    # A token of two lines names them both, so only those of more are looked up again.
    found = stored_small(posted.groupBy("h").agg(F.count("*").alias("x"), F.min("key").alias("a"), F.max("key").alias("b")).filter("x > 1"), "found")
    more = found.filter("x > 2").select("h")
    two = found.filter("x = 2").select(F.explode(F.array("a", "b")).alias("key"))
    alive, left = small(two.union(posted.join(sent(more, more.count()), "h", "left_semi").select("key")).distinct(), "alive")
    out = kept(base.join(sent(alive, left), "key", "left_semi").select("key", F.struct("doc_id", "t", "i").alias("at"), "n", "k", "s").repartition("key"))
    if out.count() > left:  # rows that agree in doc_id and text
        out = kept(out.dropDuplicates(["key"]))
        out.count()
    base.unpersist()
    return out


#: A line's tokens as a few longs: each token flips one bit, so two lines' differ in at most as many bits as tokens.
_SKETCH = ("b0", "b1", "b2", "b3")


def prefixes(lines: DataFrame) -> DataFrame:
    """(h, key, n, p, sketch): prefix tokens of lines (key, n, k, s) in the order of their counts; p is their rank."""
    tokens = lines.select("key", "n", "k", F.explode("s").alias("h"))
    counts, m = small(tokens.groupBy("h").agg(F.count("*").alias("c")).filter("c > 1"), "counts")
    if m > ORDER:
        by_level = {r["l"]: r["count"] for r in counts.groupBy(F.floor(F.log2("c")).alias("l")).count().collect()}  # a row a power of two
        least = 1
        while sum(v for level, v in by_level.items() if level >= least) > ORDER:
            least += 1
        counts = counts.filter(F.col("c") >= 2**least)
    # Lines are dealt by key, so a line's tokens meet without being moved; they are as many as the line has.
    counted = tokens.join(F.broadcast(counts), "h", "left").withColumn("c", F.coalesce("c", F.lit(1)))
    bits = [F.expr(f"bit_xor(if((h & 3) = {i}, shiftleft(1L, cast(shiftrightunsigned(h, 2) & 63 as int)), 0L))").alias(b) for i, b in enumerate(_SKETCH)]
    each = counted.groupBy("key").agg(F.min("n").alias("n"), F.min("k").alias("k"), F.sort_array(F.collect_list(F.struct("c", "h"))).alias("s"), *bits)
    ranked = each.select("key", "n", *_SKETCH, F.posexplode_outer(F.expr("slice(s, 1, k)")).alias("p", "x"))
    return ranked.select("x.h", "key", "n", "p", *_SKETCH)


def matches(pairs: DataFrame, lines: DataFrame, name: str) -> DataFrame:
    """(a, b, ok) of pairs (a, b), verified on whole token arrays."""
    s = lines.select("key", "s")
    both = pairs.join(s.withColumnsRenamed({"key": "a", "s": "x"}), "a").join(s.withColumnsRenamed({"key": "b", "s": "y"}), "b")
    both = both.withColumn("m", F.size(F.array_intersect("x", "y")))
    return stored_small(both.select("a", "b", (F.col("m") * 100 >= (F.size("x") + F.size("y") - F.col("m")) * PERCENT).alias("ok")), name)


#: Two lines that first meet at a token can match: by length and place, and by the bits they differ in.
_FITS = f"least(n - p, n_b - p_b) * 100 >= (n + n_b - least(n - p, n_b - p_b)) * {PERCENT}"
_FITS += f" and ({' + '.join(f'bit_count({b} ^ {b}_b)' for b in _SKETCH)}) * {100 + PERCENT} <= (n + n_b) * {100 - PERCENT}"


def meeting(posted: DataFrame) -> DataFrame:
    """Posted tokens of several lines, dealt by token once: a token's count, leader and rows meet without being moved
    again where components are few enough to be sent."""
    several, n = small(posted.groupBy("h").count().filter("count > 1").select("h"), "several")
    return kept(posted.join(sent(several, n), "h", "left_semi").repartition("h"))


def linked(lines: DataFrame) -> DataFrame:
    """(node, component) of the lines (key, n, k, s) that match another one."""
    posted = kept(prefixes(lines))
    met = meeting(posted)
    columns = [c for c in met.columns if c != "h"]
    tried = comp = None
    for r in range(LEADERS):
        g = with_component(met, comp)
        if r:
            mixed = g.groupBy("h").agg(F.count("*").alias("m"), F.min("g").alias("lo"), F.max("g").alias("hi")).filter("lo <> hi")
            rows, pairs = mixed.agg(F.coalesce(F.sum("m"), F.lit(0)), F.coalesce(F.sum(F.expr("m * (m - 1D) / 2")), F.lit(0.0))).first()
            if pairs <= CROWDED * rows:
                break
        # First the line whose tokens are the least rare, which is likely what the others were made from.
        lead = g.groupBy("h").agg(F.min(F.struct(F.col("p").cast("long") if r == 0 else F.xxhash64("g", F.lit(r)), "g", *columns)).alias("l"))
        lead = lead.select("h", F.col("l.g").alias("g_b"), *(F.col(f"l.{c}").alias(f"{c}_b") for c in columns))
        one = g.join(lead.hint("shuffle_hash"), "h").filter(f"g <> g_b and {_FITS}").groupBy("key").agg(F.min(F.struct("p_b", "key_b")).getField("key_b").alias("l"))
        now = matches(one.select(F.least("key", "l").alias("a"), F.greatest("key", "l").alias("b")).distinct(), lines, "led")
        tried = now if tried is None else tried.unionByName(now)
        comp = components(tried.filter("ok").select("a", "b"))

    g = with_component(met, comp)
    mixed = g.groupBy("h").agg(F.min("g").alias("lo"), F.max("g").alias("hi")).filter("lo <> hi").select("h")
    a = stored_small(g.join(mixed, "h", "left_semi"), "mixed")  # dealt anew, so that a crowded token's join can be split
    b = a.withColumnsRenamed({c: f"{c}_b" for c in a.columns})
    rest = a.join(b, F.expr(f"h = h_b AND key < key_b AND g <> g_b AND {_FITS}")).select(F.col("key").alias("a"), F.col("key_b").alias("b")).distinct()
    rest = rest.join(tried.select("a", "b").distinct(), ["a", "b"], "left_anti")
    more = matches(rest, lines, "rest").filter("ok").select("a", "b")
    if not more.isEmpty():
        comp = components(more.union(comp.select(F.col("node").alias("a"), F.col("component").alias("b"))))
    posted.unpersist()
    met.unpersist()
    return comp


def with_component(met: DataFrame, comp: DataFrame | None) -> DataFrame:
    """met with g: the component found so far that a line is in, or itself."""
    if comp is None:
        return met.withColumn("g", F.col("key"))
    return met.join(sent(comp, comp.count()), F.col("key") == F.col("node"), "left").withColumn("g", F.coalesce("component", "key")).drop("node", "component")


def removed_lines(docs: DataFrame) -> DataFrame:
    """(doc_id, t, i) of removed lines."""
    docs = docs.select("doc_id", "text")
    classes, n = repeated(docs)
    lines = narrowed(docs, classes, n)
    comp = linked(lines)
    ids = lines.join(comp, F.col("key") == F.col("node")).select("key", "component", "at")
    ids = ids.join(ids.groupBy("component").agg(F.min("at").alias("first")), "component").select("key", "first")
    firsts, f = small(ids.unionByName(classes.join(ids.select("key"), "key", "left_anti").withColumnRenamed("at", "first")), "firsts")
    lines.unpersist()
    rows = lines_of(docs).select("key", "doc_id", "t", "i").join(sent(firsts, f), "key")
    return rows.filter(~F.struct("doc_id", "t", "i").eqNullSafe(F.col("first"))).select("doc_id", "t", "i")


def line_report(docs: DataFrame) -> DataFrame:
    """Per document: doc_id, n_lines (with words), n_removed, removed (their numbers, comma-joined)."""
    gone = removed_lines(docs)
    mine = gone.groupBy("doc_id", "t").agg(F.array_sort(F.collect_set("i")).alias("r")).withColumnsRenamed({"doc_id": "_d", "t": "_t"})
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("_x"))
    each = rows.select("doc_id", F.xxhash64("_x").alias("t"), F.size(F.filter(F.split("_x", "\n"), lambda line: has_words(line))).cast("long").alias("n_lines"))
    out = each.join(mine, F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("t") == F.col("_t")), "left")
    return out.select("doc_id", "n_lines", F.coalesce(F.size("r"), F.lit(0)).cast("long").alias("n_removed"), F.coalesce(F.array_join(F.transform("r", lambda x: x.cast("string")), ","), F.lit("")).alias("removed"))


def dedup_lines(docs: DataFrame) -> DataFrame:
    """The documents without their removed lines, all columns kept."""
    mine = removed_lines(docs).groupBy("doc_id", "t").agg(F.collect_set("i").alias("r"))
    rows = docs.select(F.struct("*").alias("all"))
    on = F.col("all.doc_id").cast("long").eqNullSafe(F.col("doc_id")) & (F.xxhash64(F.coalesce("all.text", F.lit(""))) == F.col("t"))
    joined = rows.join(mine, on, "left")
    cut = F.array_join(F.filter(F.split("all.text", "\n"), lambda x, i: ~F.array_contains("r", i)), "\n")
    text = F.when(F.col("r").isNull(), F.col("all.text")).otherwise(cut)
    return joined.select(*(text.alias(c) if c == "text" else F.col("all").getField(c).alias(c) for c in docs.columns))
