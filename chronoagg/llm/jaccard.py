"""Operator 5: exact n-gram Jaccard join and its connected components.

A document's set holds the 64-bit hashes of its distinct word shingles. Steps:

1. Count, over all documents, how many hold each shingle. Tasks pre-aggregate and send sorted, delta
   coded runs; the merge keeps the frequent ones. A table of fixed size (2**23 bytes) gives each
   shingle a coarse level of frequency. It only orders shingles, so what it merges by chance costs
   time, never a result.
2. Equal sets become one class. The prefix of a class is its rarest shingles, in an order common to
   all: two sets that reach the threshold share one of them. Classes that share a prefix shingle and
   lie in the same or neighbouring size bands meet in a tile (shingle, band).
3. Each class is compared with one leader from its tiles, then with the partner of the highest bound in
   another component; this joins most groups of near copies with as many checks as members.
4. What is left are pairs of a tile in different components. Tiles are cut in blocks of at most BLOCK
   rows, compared block against block. In the tile of the first shingle they share, sets of n and m
   share at most min(n - p, m - q), p and q being its ranks: pairs that cannot reach the threshold so are left out.
5. Everywhere hashed bitmaps bound the overlap from above first:
   |A & B| <= (|A| + |B| - ones(bitmap A xor bitmap B)) / 2. Pairs that pass are checked on the sorted
   arrays of their two sets, which are made again from the texts for the classes in such pairs alone.
   Components of the links follow by rounds of stars.

Pairs inside a component need no check, so no group is expanded into all its pairs.

Class ids and shingles are 64-bit hashes; two of a billion texts share one with a chance below 3 in 100.

Cases: null or empty texts have no shingles and link with nothing; a text with fewer words than
the shingle is one shingle; repeated rows are one class; equal ids with different texts are
different nodes; an empty table gives no rows; only doc_id and text are read.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from chronoagg.llm.common import kept, plan_bytes, release, stored, stored_small, swept, unwrapped, wrapped
from chronoagg.llm.graph import components

# Sizes that bound memory, not results.
LEVEL_BITS, FREQUENT, MOST_FREQUENT = 23, 4, 1 << 19
FLUSH, BUCKET_VALUES, BLOCK, CROWD, WIDE, SEND_IDS = 1_500_000, 1_000_000, 2048, 48, 16, 2_000_000

_U = np.uint64


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


_BYTE = _mix(np.arange(1, 257, dtype=_U) * _U(0x9E3779B97F4A7C15)) | _U(1)
_STEP = _mix(np.arange(1001, 1257, dtype=_U) * _U(0x9E3779B97F4A7C15)) | _U(1)
_SPACE = np.zeros(256, bool)
_SPACE[[32, 9, 10, 11, 12, 13]] = True
_BASE = 0x100000001B3
_POWERS: list = [np.ones(1, _U), np.ones(1, _U)]


def _powers(n: int):
    """Powers of an odd base and of its inverse, modulo 2**64."""
    if len(_POWERS[0]) < n:
        size = 1 << (n - 1).bit_length()
        for k, base in enumerate((_BASE, pow(_BASE, -1, 1 << 64))):
            steps = np.full(size, base, _U)
            steps[0] = 1
            _POWERS[k] = np.cumprod(steps, dtype=_U)
    return _POWERS


def shingle_set(text: str | None, k: int = 4) -> np.ndarray:
    """Sorted distinct 64-bit hashes of a text's k-word shingles (ASCII lower case, ASCII white space)."""
    if not text:
        return np.empty(0, _U)
    raw = np.frombuffer(text.encode("utf-8", "surrogatepass").lower(), np.uint8)
    gap = _SPACE[raw]
    edge = np.flatnonzero(np.diff(np.concatenate(([True], gap, [True]))))
    starts, ends = edge[::2], edge[1::2]
    n = len(starts)
    if not n:
        return np.empty(0, _U)
    up, down = _powers(len(raw) + 1)
    total = np.zeros(len(raw) + 1, _U)
    np.cumsum(_BYTE[raw] * up[: len(raw)], out=total[1:])
    words = _mix((total[ends] - total[starts]) * down[starts] + (ends - starts).astype(_U))
    m = min(n, k)
    out = np.full(n - m + 1, m, _U)
    for j in range(m):
        out = out + words[j : n - m + 1 + j] * _STEP[j]
    return np.unique(_mix(out))


def class_id(s: np.ndarray) -> int:
    import xxhash

    h = xxhash.xxh3_64_intdigest(s.tobytes())
    return h - (1 << 64) if h >> 63 else h


def width_of(n: int, times: int = 1) -> int:
    """Bits of the bitmap of a set of n: a power of two, 64 and times n at least."""
    return max(64, 1 << int(times * n - 1).bit_length()) if n else 64


def bitmap(s: np.ndarray, times: int = 1) -> bytes:
    bits = np.zeros(width_of(len(s), times), np.uint8)
    bits[((s >> _U(7)) & _U(len(bits) - 1)).astype(np.int64)] = 1
    return np.packbits(bits, bitorder="little").tobytes()


def folded(raw: bytes, width: int) -> np.ndarray:
    """A bitmap brought to a smaller width, as 64-bit words."""
    return np.bitwise_or.reduce(np.frombuffer(raw, np.uint8).reshape(-1, width // 8), axis=0).view(_U)


class Threshold:
    """Jaccard >= percent / 100, in whole numbers."""

    def __init__(self, percent: int):
        self.percent = percent
        self.band_step = float(np.log(100.0 / (percent - 1)))

    def prefix(self, n: int) -> int:
        return n + (-self.percent * n) // 100 + 1

    def holds(self, both, a, b):
        return 100 * both >= self.percent * (a + b - both)

    def fits(self, a, b):
        """Sizes that can reach the threshold at all."""
        return 100 * np.minimum(a, b) >= self.percent * np.maximum(a, b)

    def band(self, n):
        return np.floor(np.log(n) / self.band_step).astype(np.int64)


def _coded(values: np.ndarray, counts: np.ndarray) -> bytes:
    import zstandard

    planes = np.diff(values, prepend=_U(0)).view(np.uint8).reshape(-1, 8)[:, :5].T
    return zstandard.compress(np.ascontiguousarray(planes).tobytes() + np.minimum(counts, 65535).astype("<u2").tobytes(), 1)


def _decoded(blob: bytes):
    import zstandard

    raw = np.frombuffer(zstandard.decompress(blob), np.uint8)
    n = len(raw) // 7
    wide = np.zeros((n, 8), np.uint8)
    wide[:, :5] = raw[: 5 * n].reshape(5, n).T
    return np.cumsum(wide.view(_U).ravel(), dtype=_U), raw[5 * n :].view("<u2").astype(np.int64)


def frequency_levels(docs: DataFrame, k: int) -> np.ndarray:
    """Level (0: rare) by the low bits of a shingle's 40-bit code; counted over all documents."""
    n_buckets = min(1 << 17, 1 + plan_bytes(docs) // (4 * BUCKET_VALUES))

    def count(batches):
        import pyarrow as pa

        def flush(held):
            values, counts = np.unique(np.concatenate(held), return_counts=True)
            bucket = ((values * _U(n_buckets)) >> _U(40)).astype(np.int64)
            at = np.flatnonzero(np.diff(bucket, prepend=-1))
            cut = list(zip(at, np.append(at[1:], len(values))))
            return pa.RecordBatch.from_arrays([pa.array(bucket[at]), pa.array([_coded(values[a:b], counts[a:b]) for a, b in cut], pa.binary())], ["bucket", "run"])

        held, size = [], 0
        for batch in batches:
            for text in batch.column(0):
                s = shingle_set(text.as_py(), k)
                if len(s):
                    held.append(s >> _U(24))
                    size += len(s)
                if size >= FLUSH:
                    yield flush(held)
                    held, size = [], 0
        if held:
            yield flush(held)
        held.clear()
        release()

    def merge(table):
        import pyarrow as pa

        runs = [_decoded(b) for b in table.column("run").to_pylist()]
        values, counts = (np.concatenate(x) for x in zip(*runs))
        order = np.argsort(values, kind="stable")
        values, counts = values[order], counts[order]
        at = np.flatnonzero(np.diff(values, prepend=values[0] + _U(1)))
        df = np.add.reduceat(counts, at)
        keep = df >= FREQUENT
        return pa.table({"code": values[at][keep].astype(np.int64), "df": df[keep]})

    runs = docs.select("text").mapInArrow(count, "bucket long, run binary")
    frequent = stored(runs.groupBy("bucket").applyInArrow(merge, "code long, df long"), "frequent")
    by_level = {int(r[0]): r[1] for r in frequent.groupBy(F.floor(F.log2("df"))).count().collect()}
    least = int(np.log2(FREQUENT))
    while sum(c for lv, c in by_level.items() if lv >= least) > MOST_FREQUENT:
        least += 1
    levels = np.zeros(1 << LEVEL_BITS, np.uint8)
    got = frequent.filter(F.col("df") >= 2**least).toPandas()  # MOST_FREQUENT rows at most
    slot = got["code"].to_numpy(np.int64) & ((1 << LEVEL_BITS) - 1)
    np.maximum.at(levels, slot, (np.log2(got["df"].to_numpy(np.float64)) - least + 1).astype(np.uint8) if len(got) else np.empty(0, np.uint8))
    return levels


def described(docs: DataFrame, limit: Threshold, k: int) -> DataFrame:
    """(doc_id, n, c, prefix, bits): set size, class, rarest shingles (8 bytes each), bitmap; and what docs has after doc_id and text."""
    more = docs.dtypes[2:]
    sent = docs.sparkSession.sparkContext.broadcast(frequency_levels(docs, k))
    mask = _U((1 << LEVEL_BITS) - 1)

    def describe(batches):
        import pyarrow as pa

        levels = sent.value
        for batch in batches:
            n, c, prefix, bits = [], [], [], []
            for text in batch.column(1):
                s = shingle_set(text.as_py(), k)
                n.append(len(s))
                c.append(class_id(s))
                level = levels[((s >> _U(24)) & mask).astype(np.int64)]
                prefix.append(s[np.lexsort((s, level))[: limit.prefix(len(s))]].tobytes() if len(s) else b"")
                bits.append(bitmap(s) if len(s) else b"")
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(c, pa.int64()), pa.array(prefix, pa.binary()), pa.array(bits, pa.binary()), *batch.columns[2:]], ["doc_id", "n", "c", "prefix", "bits", *(m for m, _ in more)])
        release()

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", *(m for m, _ in more))
    return rows.mapInArrow(describe, ", ".join(["doc_id long, n long, c long, prefix binary, bits binary", *(f"{m} {kind}" for m, kind in more)]))


def memberships(classes: DataFrame, limit: Threshold) -> DataFrame:
    """(h, c, n, p): classes that meet another of fitting size at prefix shingle h, which is their p-th rarest."""

    def spread(batches):
        import pyarrow as pa

        for batch in batches:
            prefix = [np.frombuffer(p.as_py(), np.int64) for p in batch.column(2)]
            times = np.fromiter(map(len, prefix), np.int64, len(prefix))
            if times.sum():
                c, n = (np.repeat(batch.column(k).to_numpy(zero_copy_only=False), times) for k in (0, 1))
                p = np.concatenate([np.arange(t) for t in times])
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(prefix)), pa.array(c), pa.array(n), pa.array(p)], ["h", "c", "n", "p"])

    def meet(batches):
        """Rows sorted by (h, n); one stays if the row before or after has its h and a fitting size."""
        import pyarrow as pa

        names = ["h", "c", "n", "p"]
        last, stay = None, False  # the last row so far and whether it stays
        for batch in batches:
            cols = [batch.column(k).to_numpy(zero_copy_only=False) for k in range(4)]
            if not len(cols[0]):
                continue
            if last is not None:
                cols = [np.concatenate(([x], c)) for x, c in zip(last, cols)]
            h, _, n, _ = cols
            stays = np.zeros(len(h), bool)
            stays[0] = stay
            next_too = (h[:-1] == h[1:]) & limit.fits(n[:-1], n[1:])
            stays[:-1] |= next_too
            stays[1:] |= next_too
            last, stay = [c[-1] for c in cols], bool(stays[-1])
            if stays[:-1].any():
                yield pa.RecordBatch.from_arrays([pa.array(c[:-1][stays[:-1]]) for c in cols], names)
        if last is not None and stay:
            yield pa.RecordBatch.from_arrays([pa.array([x], pa.int64()) for x in last], names)

    spread_rows = classes.select("c", "n", "prefix").mapInArrow(spread, "h long, c long, n long, p long")
    dealt = spread_rows.repartition("h").sortWithinPartitions("h", "n")
    return dealt.mapInArrow(meet, "h long, c long, n long, p long")


def tiles(members: DataFrame, comp: DataFrame | None, limit: Threshold) -> DataFrame:
    """(h, band, own, c, n, p, g): each class in its own size band's tile and the next one's; g: component so far."""
    own = F.floor(F.log("n") / F.lit(limit.band_step))
    rows = members.withColumn("own", own)
    rows = rows.withColumn("g", F.col("c")) if comp is None else rows.join(comp, F.col("c") == F.col("node"), "left").withColumn("g", F.coalesce("component", "c"))
    return rows.select("h", F.explode(F.array("own", F.col("own") + 1)).alias("band"), "own", "c", "n", "p", "g")


def led(members: DataFrame, limit: Threshold) -> DataFrame:
    """Pairs (a, b): each class and the leader that most of its tiles have.

    The leader of a tile is the class in which the shared shingle ranks first: with the fewest rare
    shingles of its own it is likeliest to be what the others were made from.
    """
    t = tiles(members, None, limit).withColumn("o", F.xxhash64("c"))
    lead = t.groupBy("h", "band").agg(F.min(F.struct("p", "o", "c")).alias("l")).select("h", "band", F.col("l.c").alias("l"))
    met = t.join(lead, ["h", "band"]).filter("c <> l").groupBy("c", "l").agg(F.count("*").alias("m"))
    own = met.groupBy("c").agg(F.max(F.struct("m", "l")).alias("x"))
    return own.select(F.least("c", "x.l").alias("a"), F.greatest("c", "x.l").alias("b")).distinct()


def possible(pairs: DataFrame, bits: DataFrame, limit: Threshold) -> DataFrame:
    """The pairs whose bitmaps allow the threshold."""

    def compare(batches):
        import pyarrow as pa

        for batch in batches:
            na, nb = (batch.column(k).to_numpy() for k in (2, 3))
            keep = limit.fits(na, nb)
            for i in np.flatnonzero(keep):
                x, y = batch.column(4)[i].as_py(), batch.column(5)[i].as_py()
                w = 8 * min(len(x), len(y))
                apart = int(np.bitwise_count(folded(x, w) ^ folded(y, w)).sum())
                keep[i] = limit.holds((na[i] + nb[i] - apart) // 2, na[i], nb[i])
            yield batch.select(["a", "b"]).filter(pa.array(keep))

    for k in ("a", "b"):
        pairs = pairs.join(bits.select(F.col("c").alias(k), F.col("n").alias(f"n{k}"), F.col("bits").alias(f"m{k}")), k)
    return pairs.select("a", "b", "na", "nb", "ma", "mb").mapInArrow(compare, "a long, b long")


def made_again(keys: DataFrame, docs: DataFrame, classes: DataFrame, k: int, out: str, of) -> DataFrame:
    """(c, <out>) of classes (c): of(set) as bytes, from their texts. One scan; only the wanted texts are hashed."""
    wanted = keys.join(classes.select("c", "least"), "c").select("least")
    ids = F.broadcast(wanted) if wanted.count() <= SEND_IDS else wanted

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            sets = [shingle_set(t.as_py(), k) for t in batch.column(0)]
            yield pa.RecordBatch.from_arrays([pa.array([class_id(s) for s in sets], pa.int64()), pa.array([of(s) for s in sets], pa.binary())], ["c", out])

    texts = docs.join(ids, F.col("doc_id").cast("long").eqNullSafe(F.col("least")), "left_semi").select("text")
    return kept(texts.mapInArrow(run, f"c long, {out} binary"))


def crowded(members: DataFrame, docs: DataFrame, classes: DataFrame, k: int) -> DataFrame:
    """(c, wide): wider bitmaps of the classes that meet many others at one shingle."""
    full = members.groupBy("h").count().filter(F.col("count") >= CROWD).select("h")
    keys = stored_small(members.join(full, "h", "left_semi").select("c").distinct(), "crowded")
    wide = made_again(keys, docs, classes, k, "wide", lambda s: bitmap(s, WIDE) if len(s) else b"")
    # Rows that share a doc_id with a wanted class, but not its text, are made along with it.
    return kept(wide.join(keys, "c", "left_semi").dropDuplicates(["c"]))


def links_of(pairs: DataFrame, docs: DataFrame, classes: DataFrame, limit: Threshold, k: int) -> DataFrame:
    """(a, b, ok) of pairs (a, b), decided on the sorted arrays of both sets."""
    pairs = stored_small(pairs, "pairs")
    sets = made_again(pairs.select(F.explode(F.array("a", "b")).alias("c")).distinct(), docs, classes, k, "s", lambda s: s.tobytes())

    def check(batches):
        import pyarrow as pa

        for batch in batches:
            ok = []
            for x, y in zip(batch.column(2), batch.column(3)):
                x, y = np.frombuffer(x.as_buffer(), _U), np.frombuffer(y.as_buffer(), _U)
                both = len(np.intersect1d(x, y, assume_unique=True)) if limit.fits(len(x), len(y)) else 0
                ok.append(bool(limit.holds(both, len(x), len(y))))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(ok, pa.bool_())], ["a", "b", "ok"])

    with_a = pairs.join(sets.select(F.col("c").alias("a"), F.col("s").alias("sa")), "a")
    both = with_a.join(sets.select(F.col("c").alias("b"), F.col("s").alias("sb")), "b")
    out = stored_small(both.select("a", "b", "sa", "sb").mapInArrow(check, "a long, b long, ok boolean"), "checked")
    sets.unpersist()
    swept(docs.sparkSession)
    return out


def compared(members: DataFrame, bits: DataFrame, wide: DataFrame, comp: DataFrame, limit: Threshold, best: bool) -> DataFrame:
    """Pairs (a, b) of a tile, in different components so far, that the bounds allow; with `best`, only
    each class's pair of the highest bound."""
    t = tiles(members, comp, limit)
    mixed = t.groupBy("h", "band").agg(F.count("*").alias("m"), F.min("g").alias("lo"), F.max("g").alias("hi"), F.max("own").alias("top")).filter("lo <> hi and top = band")
    rows = t.join(mixed.select("h", "band", "m"), ["h", "band"]).join(bits.select("c", "bits"), "c").join(wide, "c", "left")
    # Where many meet, a wider bitmap costs less than the pairs it saves.
    rows = rows.withColumn("bits", F.when(F.col("m") >= CROWD, F.col("wide")).otherwise(F.col("bits"))).drop("wide")
    blocks = F.ceil(F.col("m") / BLOCK).cast("int")
    rows = rows.withColumn("k", F.pmod(F.xxhash64("c"), blocks).cast("int"))
    # A row of block k meets blocks x <= k as the second and y >= k as the first.
    rows = rows.withColumn("o", F.explode(F.sequence(F.lit(0), blocks - 1))).select("h", "band", F.least("k", "o").alias("x"), F.greatest("k", "o").alias("y"), "k", "own", "c", "n", "g", "p", "bits")

    def compare(batches):
        import pyarrow as pa

        held: list = []
        key = None
        for batch in batches:
            keys = np.stack([batch.column(i).to_numpy(zero_copy_only=False).astype(np.int64) for i in range(4)], 1)
            cuts = np.concatenate(([0], np.flatnonzero((keys[1:] != keys[:-1]).any(1)) + 1, [len(keys)]))
            for s, e in zip(cuts[:-1], cuts[1:]):
                if s == e:
                    continue
                if key is not None and tuple(keys[s]) != key:
                    yield from done(held, key)
                    held = []
                key = tuple(keys[s])
                held.append(batch.slice(s, e - s))
        if held:
            yield from done(held, key)

    def done(held, key):
        import pyarrow as pa

        t = pa.Table.from_batches(held)
        k, own, c, n, g, p = (t.column(i).to_numpy() for i in range(4, 10))
        if len(c) < 2 or (g == g[0]).all():
            return
        band, x, y = key[1:]
        raw = t.column(10).to_pylist()
        width = 8 * min(map(len, raw))
        maps = np.stack([folded(r, width) for r in raw])
        first, second = np.flatnonzero(k == x), np.flatnonzero(k == y)
        top, partner = np.zeros(len(c)), np.zeros(len(c), np.int64)
        for i in first:
            j = second[second > i] if x == y else second
            # Should h be the first shingle they share, what stands before it is not shared.
            j = j[(g[j] != g[i]) & (np.maximum(own[j], own[i]) == band) & limit.holds(np.minimum(n[j] - p[j], n[i] - p[i]), n[j], n[i])]
            if not len(j):
                continue
            apart = np.bitwise_count(maps[j] ^ maps[i]).sum(1, dtype=np.int64)
            most = (n[j] + n[i] - apart) // 2
            fit = limit.holds(most, n[j], n[i])
            j, most = j[fit], most[fit]
            if not len(j):
                continue
            if best:
                score = most / (n[j] + n[i])
                up = score > top[j]
                top[j[up]], partner[j[up]] = score[up], c[i]
                z = int(np.argmax(score))
                if score[z] > top[i]:
                    top[i], partner[i] = score[z], c[j[z]]
            else:
                yield pa.RecordBatch.from_arrays([pa.array(np.minimum(c[j], c[i])), pa.array(np.maximum(c[j], c[i])), pa.array(most / (n[j] + n[i]))], ["a", "b", "score"])
        if best and top.any():
            at = top > 0
            yield pa.RecordBatch.from_arrays([pa.array(c[at]), pa.array(partner[at]), pa.array(top[at])], ["a", "b", "score"])

    key = ["h", "band", "x", "y"]
    met = rows.repartition(*key).sortWithinPartitions(*key).mapInArrow(compare, "a long, b long, score double")
    if not best:
        return met.select("a", "b").distinct()
    own = met.groupBy("a").agg(F.max_by("b", F.struct("score", "b")).alias("b"))
    return own.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def parted(rows: DataFrame, percent: int, k: int, *also: str) -> tuple[DataFrame, DataFrame]:
    """(rows as `described`, (c, id, *also) of the classes with copies or links): id is the least doc_id
    that links reach, and `also` may name g, the component."""
    limit = Threshold(percent)
    docs = rows.select("doc_id", "text")
    each = stored(described(rows, limit, k), "described")
    held = each.filter("n > 0")
    classes = kept(held.groupBy("c").agg(F.first("n").alias("n"), F.min("doc_id").alias("least"), F.count("*").alias("copies"), F.first("prefix").alias("prefix"), F.first("bits").alias("bits")))
    members = kept(memberships(classes, limit))
    bits = classes.select("c", "n", "bits")

    def united(comp: DataFrame, links: DataFrame) -> DataFrame:
        return components(links.union(comp.select(F.col("node").alias("a"), F.col("component").alias("b"))))

    wide = crowded(members, docs, classes, k)
    # One leader a class, then its likeliest partner: as many checks as classes.
    checked = links_of(possible(led(members, limit), bits, limit), docs, classes, limit, k)
    comp = components(checked.filter("ok").select("a", "b"))
    # All that is left, last.
    for best in (True, False):
        rest = compared(members, bits, wide, comp, limit, best).join(checked.select("a", "b"), ["a", "b"], "left_anti")
        judged = links_of(rest, docs, classes, limit, k)
        more = judged.filter("ok").select("a", "b")
        checked = checked.union(judged)
        if not more.isEmpty():
            comp = united(comp, more)

    # Least id of a component; only rows of classes with copies or links are looked up.
    ids = classes.join(comp, F.col("c") == F.col("node"), "left").select("c", F.coalesce("component", "c").alias("g"), "least", "copies", F.col("node").isNotNull().alias("linked"))
    named = ids.filter("linked").groupBy("g").agg(F.min("least").alias("id"))
    looked = stored_small(ids.filter("linked or copies > 1").join(named, "g", "left").select("c", F.coalesce("id", "least").alias("id"), *also), "looked")
    for held in (members, classes, wide):
        held.unpersist()
    swept(docs.sparkSession)
    if looked.count() <= SEND_IDS:
        looked = F.broadcast(looked)
    return each, looked


def jaccard_components(docs: DataFrame, percent: int = 85, k: int = 4) -> DataFrame:
    """Per row of docs: doc_id, n_shingles, component_id (least doc_id that links reach)."""
    each, looked = parted(docs.select("doc_id", "text"), percent, k)
    out = each.select("doc_id", "n", "c").join(looked, "c", "left")
    known = F.when(F.col("n") > 0, F.col("id"))
    return out.select("doc_id", F.col("n").alias("n_shingles"), F.coalesce(known, F.col("doc_id")).alias("component_id"))


def keep_one(docs: DataFrame, percent: int = 80, k: int = 5, one_an_id: bool = True) -> DataFrame:
    """One row of each component, with its own columns: that of the least doc_id, rows without one last.

    Rows are told apart by doc_id and text, so a row stays unless an earlier one is in its own component;
    texts without words are in none. With `one_an_id`, of the rows that are left and share a
    doc_id only the first by text stays, whatever it is.
    """
    each, looked = parted(docs.select("doc_id", "text", F.xxhash64("text").alias("t")), percent, k, "g")
    rows = stored_small(each.filter("n > 0").join(looked.select("c", "g"), "c").groupBy("g", "doc_id", "t").count(), "linked")
    first = rows.groupBy("g").agg(F.min(F.struct(F.col("doc_id").isNull().alias("z"), "doc_id", "t")).alias("f"))
    first = stored_small(first.select("g", F.col("f.doc_id").alias("first_id"), F.col("f.t").alias("first_t")), "first")
    marked = rows.join(F.broadcast(first) if first.count() <= SEND_IDS else first, "g")
    stays = F.col("doc_id").eqNullSafe(F.col("first_id")) & (F.col("t") == F.col("first_t"))
    same = F.col("doc_id").eqNullSafe(F.col("_id")) & (F.xxhash64("text") == F.col("_t"))

    def named(found: DataFrame, name: str) -> DataFrame:
        out = stored_small(found.select(F.col("doc_id").alias("_id"), F.col("t").alias("_t")), name)
        return F.broadcast(out) if out.count() <= SEND_IDS else out

    out = wrapped(docs, "doc_id", "text").join(named(marked.filter(~stays), "gone"), same, "left_anti")
    twice = named(marked.filter(stays & (F.col("count") > 1)), "twice")
    if not twice.isEmpty():
        # One of equal texts under one id; aggregated, since they may be very many.
        least = out.join(twice, same, "left_semi").groupBy("doc_id", F.xxhash64("text")).agg(F.min_by("row", F.xxhash64("row")).alias("row"))
        out = out.join(twice, same, "left_anti").unionByName(least.select("row", "row.doc_id", "row.text"))
    if not one_an_id:
        return unwrapped(out, docs.columns)
    many = stored_small(each.filter("doc_id is not null").groupBy("doc_id").count().filter("count > 1").select(F.col("doc_id").alias("_many")), "many")
    if many.isEmpty():
        return unwrapped(out, docs.columns)
    if many.count() <= SEND_IDS:
        many = F.broadcast(many)
    shared = F.col("doc_id") == F.col("_many")
    order = Window.partitionBy("doc_id").orderBy("text", F.xxhash64("row"))
    again = out.join(many, shared, "left_semi").withColumn("_first", F.row_number().over(order)).filter("_first = 1").drop("_first")
    return unwrapped(out.join(many, shared, "left_anti").unionByName(again), docs.columns)
