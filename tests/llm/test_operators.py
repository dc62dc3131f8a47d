"""The document operators against brute force, exact round trips and held-out accuracy."""

import hashlib
import random
import re
import zlib
from collections import Counter

import duckdb
import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from chronoagg.llm import decontaminate, fingerprint, jaccard, line_dedup, mixing, pii, quality, queries, token_counts, token_files, toxicity
from chronoagg.llm.common import ChunkEncoder

SF, BIG = "/root/testdata/sf0.001", "/root/testdata/sf0.01"
BAD = [None, "", " \n\t ", "a", "a a a a a a a a a a", "x" * 5000, "word " * 3000, "é ü ñ 漢字 😀 á", "<|endoftext|> 'll don't ... 3.14, a_b. !!."]


#: Names that operators use for columns of their own.
NAMES = ("size", "h", "key", "n", "c", "id", "y", "at", "words", "n_words", "_ranges", "_items", "_score", "_of", "_target", "_size", "_copies", "_copy", "_source_size", "_id", "_t", "_many", "_first", "row", "g", "t", "r", "all", "_d", "_x", "i", "line", "copies", "taken", "target")


def awkward(spark, schema, extra=()):
    """Nulls in every column, empty and long texts, ties, repeated rows and ids."""
    rows = [(i, t, "en", f"s{i % 3}", 1) for i, t in enumerate([*BAD, *extra])]
    rows += [rows[3], rows[4], (3, "another text with id three", None, None, None), (None, None, None, None, None), (None, "no id here", "en", "s0", 2)]
    return spark.createDataFrame(rows, schema)


def with_clashes(df):
    """Columns that operators might use for themselves."""
    return df.withColumns({c: F.lit("mine") for c in NAMES})


def test_chunks_are_whole_texts(tokenizer):
    from tokenizers import Tokenizer

    tok, a, b = Tokenizer.from_file(tokenizer), ChunkEncoder(tokenizer, limit=50), ChunkEncoder(tokenizer, limit=50, spans=True)
    assert a.by_chunk and a.plain

    @settings(max_examples=400, deadline=None)
    @given(st.text(st.sampled_from("aBéßÉ1!.,' \n\t_-…́İ\x1c\xa0中½") | st.characters(exclude_categories=["Cs"]), max_size=40))
    def check(x):
        e = tok.encode(x, add_special_tokens=False)
        assert a.encode(x) == np.array(e.ids, "<u4").tobytes()
        ids, spans = b.encode_spans(x)
        assert ids.tolist() == e.ids and spans.tolist() == [list(o) for o in e.offsets]

    check()
    for t in BAD[1:]:
        assert a.encode(t) == np.array(tok.encode(t, add_special_tokens=False).ids, "<u4").tobytes()


def test_token_files(spark, docs_schema, tokenizer):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(tokenizer)
    df = awkward(spark, docs_schema)
    files = token_files.write_token_files(with_clashes(df), tokenizer)
    got = token_files.read_token_files(spark, files).collect()
    dig = {(r.doc_id, r.start): r for r in token_files.read_token_digests(spark, files).collect()}
    want = sorted((-1 if r.doc_id is None else r.doc_id, np.array([*tok.encode(r.text or "", add_special_tokens=False).ids, 2], "<u4").tobytes()) for r in df.collect())
    assert sorted((-1 if r.doc_id is None else r.doc_id, bytes(r.ids)) for r in got) == want
    at = 0
    for r in sorted(got, key=lambda r: r.start):
        assert r.start == at and r.n_tokens == len(r.ids) // 4
        d = dig[(r.doc_id, r.start)]
        assert d.ids_crc32 == zlib.crc32(r.ids) and d.n_tokens == r.n_tokens
        at += r.n_tokens
    ids = [r.doc_id for r in sorted(got, key=lambda r: r.start) if r.doc_id is not None]
    assert ids == sorted(ids)
    assert token_files.write_token_files(df.limit(0), tokenizer).shards == []


def test_shard_random_access(tmp_path):
    p = tmp_path / "x.tok"
    with p.open("wb") as f:
        w = token_files.ShardWriter(f)
        for i in range(50):
            w.add(i, np.arange(i, dtype="<u4").tobytes())
        w.finish()
    with p.open("rb") as f:
        r = token_files.ShardReader(f)
        assert len(r) == 50 and r.read(7) == np.arange(7, dtype="<u4").tobytes() and r.read(0) == b""
    import zstandard

    raw = p.read_bytes()
    whole = zstandard.ZstdDecompressor().stream_reader(raw, read_across_frames=True).read()
    assert whole == b"".join(np.arange(i, dtype="<u4").tobytes() for i in range(50))
    broken = bytearray(raw)
    broken[int(r.starts[30]) + int(r.frames[30]["packed"]) - 5] ^= 255
    q = tmp_path / "y.tok"
    q.write_bytes(broken)
    with q.open("rb") as f, pytest.raises(Exception):
        token_files.ShardReader(f).read(30)


def test_token_counts(spark, docs_schema, tokenizer):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(tokenizer)
    df = awkward(spark, docs_schema, ["one two\nthree four five\n\nsix", "extraordinarily incomprehensible"])
    for kw in ({}, {"width": 7}, {"pattern": "e"}):
        rows = token_counts.attribute_tokens(with_clashes(df).drop("n"), tokenizer, **kw).collect()
        total = sum(len(tok.encode(r.text or "", add_special_tokens=False).ids) for r in df.collect())
        assert sum(r.n_tokens for r in rows) == total
        # By the definition, token by token.
        want = Counter()
        for r in df.collect():
            text = r.text or ""
            starts = list(range(0, max(len(text), 1), kw["width"])) if "width" in kw else [0, *(m.end() for m in re.finditer(kw.get("pattern", "\n"), text))]
            ends = [*starts[1:], len(text)]
            for a, b in tok.encode(text, add_special_tokens=False).offsets:
                held = [max(0, min(e, b) - max(s, a)) for s, e in zip(starts, ends)]
                want[r.doc_id, held.index(max(held)) if max(held) else max(i for i, s in enumerate(starts) if s <= a)] += 1
        got = Counter()
        for r in rows:
            got[r.doc_id, r.section] += r.n_tokens
        assert +got == +want
    spans = np.array([[0, 4], [3, 9], [4, 6]])
    assert token_counts.allocate(spans, np.array([0, 2, 5]), 9).tolist() == [1, 1, 1]  # a tie goes to the first, most points win


def test_mixing(spark, docs_schema):
    df = awkward(spark, docs_schema, [f"w {i} " * (i % 7) for i in range(60)])
    r = mixing.mix_report(df).collect()
    assert sum(x["size"] for x in r) == sum(len((t or "").encode().split()) for (t,) in df.select("text").collect())
    assert all(x.taken <= 2 * x["size"] and x.target <= 2 * x.source_size + 1e-9 for x in r)
    assert sorted(map(str, r)) == sorted(map(str, mixing.mix_report(df.repartition(5)).collect()))
    per = {x.source: (x.source_size, x.target) for x in df.select("doc_id", "source").join(mixing.mix_report(df), "doc_id").collect()}
    assert len(per) >= 3
    out = mixing.mix(with_clashes(df).drop("n"))
    assert out.count() == sum(x.copies for x in r)
    assert mixing.mix_report(df.limit(0)).count() == 0


def test_mixing_levels(spark):
    rng = random.Random(1)
    for _ in range(3):
        sizes = [(f"s{i:02d}", rng.choice([1, 5, 40, 400, 3000])) for i in range(9)]
        got = {r.source: r.target for r in mixing.source_targets(spark.createDataFrame(sizes, "source string, source_size long")).collect()}
        # Rounds, as the contract words it.
        w = {s: (5, 2, 1)[i % 3] for i, (s, _) in enumerate(sorted(sizes))}
        cap, left, open_ = {s: 2 * n for s, n in sizes}, 1.5 * sum(n for _, n in sizes), set(w)
        want = {}
        while open_:
            level = left / sum(w[s] for s in open_)
            full = {s for s in open_ if w[s] * level > cap[s]}
            if not full:
                want |= {s: w[s] * level for s in open_}
                break
            want |= {s: float(cap[s]) for s in full}
            left -= sum(cap[s] for s in full)
            open_ -= full
        assert got == pytest.approx(want)


def brute_hits(text, items, size=10):
    low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low)
    hit, found = set(), set()
    for item, t in items:
        iw = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or ""))
        n = min(size, len(iw))
        for i in range(len(iw) - n + 1 if n else 0):
            for j in range(len(words) - n + 1):
                if words[j : j + n] == iw[i : i + n]:
                    hit |= set(range(j, j + n))
                    found.add(item)
    return len(words), len(hit), found


def test_decontamination(spark, docs_schema, monkeypatch):
    items = [(1, "One two three four five six seven eight nine ten eleven"), (2, "short one"), (3, None), (4, ""), (None, "alpha beta"), (2, "Short-One!")]
    texts = ["zero ONE two-three four five six seven eight nine ten eleven twelve", "a short one here", "short", "alpha, beta", "nothing"]
    df = awkward(spark, docs_schema, texts)
    bench = spark.createDataFrame(items, "item_id long, text string")
    for block in (32 << 20, 20):
        monkeypatch.setattr(decontaminate, "BLOCK_BYTES", block)
        got = decontaminate.contamination(with_clashes(df), bench).collect()
        want = []
        for r in df.collect():
            n, h, f = brute_hits(r.text, items)
            names = {x for x in f if x is not None}
            want.append((r.doc_id, n, h, len(names), decontaminate.digest_of(names), h > 0))
        assert sorted(map(str, (tuple(x) for x in got))) == sorted(map(str, want))
    clean = decontaminate.remove_contaminated(df, bench)
    assert clean.columns == df.columns and clean.count() == sum(not w[5] for w in want)
    assert decontaminate.contamination(df, bench.limit(0)).filter("contaminated").count() == 0


def word_sets(texts, k):
    out = []
    for t in texts:
        w = (t or "").encode().lower().split()
        out.append({tuple(w[i : i + k]) for i in range(max(len(w) - k + 1, 1))} if w else set())
    return out


def closure(keys, sets, percent):
    up = list(range(len(sets)))

    def top(i):
        while up[i] != i:
            i = up[i]
        return i

    for i in range(len(sets)):
        for j in range(i):
            m = len(sets[i] & sets[j])
            if sets[i] and sets[j] and 100 * m >= percent * (len(sets[i]) + len(sets[j]) - m):
                up[top(i)] = top(j)
    low = {}
    for i, k in enumerate(keys):
        low[top(i)] = min(low.get(top(i), 1 << 60), 1 << 60 if k is None else k)
    return [None if low[top(i)] == 1 << 60 else low[top(i)] for i in range(len(sets))]


def variants(seed, n):
    r = random.Random(seed)
    base = [f"w{r.randint(0, 400)}" for _ in range(120)]
    out = []
    for _ in range(n):
        t = list(base)
        for _ in range(r.choice([0, 1, 2, 3, 5, 9, 20])):
            t[r.randrange(len(t))] = f"x{r.randint(0, 10**6)}"
        out.append(" ".join(t[: r.choice([120, 118, 110, 60])]))
    return out


@pytest.mark.parametrize("percent,k", [(85, 4), (80, 5)])
def test_jaccard_components(spark, docs_schema, percent, k, monkeypatch):
    monkeypatch.setattr(jaccard, "BLOCK", 16)
    df = awkward(spark, docs_schema, [*variants(1, 60), *variants(2, 5), *(f"own text number {i} with some words {i * 7}" for i in range(20)), "One Two", "one  two"])
    rows = df.collect()
    got = jaccard.jaccard_components(with_clashes(df), percent, k).collect()
    sets = word_sets([r.text for r in rows], k)
    ids = closure([r.doc_id for r in rows], sets, percent)
    want = [(r.doc_id, len(s), i) for r, s, i in zip(rows, sets, ids)]
    # A null component stands for a row without an id that links with no row that has one.
    assert sorted(map(str, (tuple(x) for x in got))) == sorted(map(str, want))
    assert jaccard.jaccard_components(df.limit(0)).count() == 0


def test_jaccard_bounds():
    t = jaccard.Threshold(85)
    r = random.Random(5)
    for _ in range(300):
        a = {r.getrandbits(64) for _ in range(r.randint(1, 60))}
        b = (set(list(a)[: r.randint(0, len(a))])) | {r.getrandbits(64) for _ in range(r.randint(0, 6))} or {1}
        x, y = (np.array(sorted(s), np.uint64) for s in (a, b))
        w = 8 * min(len(jaccard.bitmap(x)), len(jaccard.bitmap(y)))
        apart = int(np.bitwise_count(jaccard.folded(jaccard.bitmap(x), w) ^ jaccard.folded(jaccard.bitmap(y), w)).sum())
        assert len(a & b) <= (len(a) + len(b) - apart) // 2
        if t.holds(len(a & b), len(a), len(b)):
            assert set(x[: t.prefix(len(x))].tolist()) & set(y[: t.prefix(len(y))].tolist())
            assert abs(int(t.band(np.array(len(a)))) - int(t.band(np.array(len(b))))) <= 1


def test_keep_one(spark, docs_schema):
    df = awkward(spark, docs_schema, variants(3, 12))
    out = jaccard.keep_one(df)
    assert out.columns == df.columns
    ids = [r.doc_id for r in out.collect() if r.doc_id is not None]
    assert len(ids) == len(set(ids))


def test_keep_one_by_row(spark, docs_schema):
    near = variants(7, 3)[0]
    rows = [(1, near), (None, near + " more"), (5, near + " less"), (5, "nothing like it at all here"), (5, "and a third text under five")]
    rows += [(None, "no id here"), (None, "none here either"), (None, "no id here"), (None, None), (6, ""), (6, ""), (7, "twice the same"), (7, "twice the same")]
    df = spark.createDataFrame([(i, t, "en", "s", 1) for i, t in rows], docs_schema)
    gone = {(None, near + " more"), (5, near + " less")}
    want = [r for r in rows if r not in gone]
    for copy in ((None, "no id here"), (7, "twice the same")):
        want.remove(copy)
    out = jaccard.keep_one(df, one_an_id=False)
    assert out.columns == df.columns
    assert sorted(map(str, ((r.doc_id, r.text) for r in out.collect()))) == sorted(map(str, want))
    # One row an id, on demand: rows without an id are as before.
    left = [(r.doc_id, r.text) for r in jaccard.keep_one(df).collect()]
    assert (5, "and a third text under five") in left and sum(i == 5 for i, _ in left) == 1 and sum(i is None for i, _ in left) == 3


def held_out(report, label, sf):
    y = duckdb.sql(f"SELECT doc_id, {label} FROM '{sf}/labels.parquet'").fetchall()
    got = {r.doc_id: r for r in report.collect()}
    pairs = [(got[d], v) for d, v in y if got[d].held_out]
    assert all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5) for r in got.values())
    return sum(r.predicted == v for r, v in pairs) / len(pairs)


def test_toxicity(spark, docs_schema):
    assert held_out(queries.op6_toxicity(spark, BIG), "toxic", BIG) >= 0.93
    labels = spark.createDataFrame([(i, 1, i % 2) for i in range(9)] + [(None, 1, 1), (4, None, None)], "doc_id long, quality int, toxic int")
    df = awkward(spark, docs_schema)
    r = toxicity.toxicity(with_clashes(df), labels).collect()
    assert len(r) == df.count() and all(0 <= x.score <= 1 for x in r)
    same = {x.score for x in r if x.doc_id == 4}
    assert len(same) == 1
    assert toxicity.toxicity(df, labels.limit(0)).filter("score = 0 and predicted = 0").count() == df.count()
    assert toxicity.keep_clean(df, labels).columns == df.columns


def test_toxicity_sends_its_tables_once(spark, docs_schema, monkeypatch):
    """The driver holds what it sends until the rows are written."""
    texts = [f"word{i % 7} {'calm' if i % 2 else 'vile'} own{i}" for i in range(30)]
    docs = spark.createDataFrame([(i, t, "en", "s", 1) for i, t in enumerate(texts)], docs_schema)
    labels = spark.createDataFrame([(i, 1, 1 - i % 2) for i in range(30)], "doc_id long, quality int, toxic int")
    sent, send = [], type(spark.sparkContext).broadcast
    monkeypatch.setattr(type(spark.sparkContext), "broadcast", lambda sc, x: sent.append(x) or send(sc, x))
    kept = toxicity.keep_clean(docs, labels)
    assert 0 < kept.count() < 30
    assert len(sent) == 1


def test_toxicity_counts_all_rows(spark, docs_schema):
    texts = [f"own{i:03d} own{i:03d} {'calm' if i % 2 else 'vile'}" for i in range(40)] + ["ωψ", None]
    texts[:38] = [f"{t} one{i:03d}" for i, t in enumerate(texts[:38])]
    docs = spark.createDataFrame([(i, t, "en", "s", 1) for i, t in enumerate(texts)] + [(None, "ξζ", "en", "s", 1)], docs_schema)
    labels = spark.createDataFrame([(i, 1, 1 - i % 2) for i in range(40)], "doc_id long, quality int, toxic int")
    model = toxicity.fit(docs, labels, learn=F.col("id") < 38, per_class=4)

    def seen(gram):
        return bool(model.pair.ratio.find(toxicity.gram_key(gram))[0][0])

    # Class counts: all labelled rows that may be learnt from, but for what the curve is fitted to (eight at most).
    assert sum(seen(f"own{i:03d}") for i in range(38)) >= 30 and not seen("own038")
    assert sum(seen(f"one{i:03d}") for i in range(38)) >= 30  # once each
    found = toxicity.gram_counts(docs.select(F.lit(True).alias("y0"), F.lit(False).alias("y1"), "text")).agg(F.sum("a"), F.sum("b"), F.sum("whole")).first()
    want = sum(toxicity.grams_of(Counter(" ".join(t for t in [*texts, "ξζ"] if t).split())).values())
    assert (found[0], found[1], found[2]) == (want, 0, want)
    # Shared counts: rows without a label or an id too.
    assert seen("ωψ") and seen("ξζ")


def test_kneser_ney_is_a_distribution():
    """Against the definition, class by class: probabilities after each history add up to one, and ratios agree."""
    r = random.Random(5)
    texts = [Counter("".join(r.choice("ab" if k else "aab") for _ in range(r.randint(1, 9))) for _ in range(60)) for k in (0, 1)]
    grams = [toxicity.grams_of(t) for t in texts]
    counts = {g: (grams[0][g], grams[1][g]) for g in {*grams[0], *grams[1]}}
    pair = toxicity.KneserNeyPair.fitted(counts)
    signs = sorted({g for g in counts if len(g) == 1})
    before = sorted({g[0] for g in counts})

    def own(g, k):
        if g not in counts:
            return 0
        if len(g) <= toxicity.SHARED:
            return sum(x + g in counts for x in before) or sum(counts[g])
        if len(g) == toxicity.ORDER or g[0] == toxicity.START:
            return counts[g][k]
        return sum(counts.get(x + g, (0, 0))[k] > 0 for x in before)

    def probability(h, w, k):
        seen = [own(h + x, k) for x in signs]
        lower = probability(h[1:], w, k) if h else 1 / len(signs)
        if not sum(seen):
            return lower
        return (max(own(h + w, k) - toxicity.DISCOUNT, 0) + toxicity.DISCOUNT * sum(x > 0 for x in seen) * lower) / sum(seen)

    for h in {g[:-1] for g in counts}:
        assert [sum(probability(h, w, k) for w in signs) for k in (0, 1)] == pytest.approx([1, 1])
    for chunk in ("a", "bbbb", "abab", "aaaaaaaaa", "babab", "bbabbab"):
        e = toxicity.expression(chunk)
        want = sum(np.log(probability(h, e[i], 1) / probability(h, e[i], 0)) for i in range(1, len(e)) for h in [e[max(0, i - toxicity.ORDER + 1) : i]])
        assert pair.of(chunk) == pytest.approx(want, abs=1e-4), chunk


def test_columns_of_any_name(spark, docs_schema):
    """Stages give back all columns of docs as they were, whatever these are called."""
    docs = awkward(spark, docs_schema, ["short one here", "vile words", *variants(3, 4)])
    labels = spark.createDataFrame([(i, 1, i % 2) for i in range(9)], "doc_id long, quality int, toxic int")
    bench = spark.createDataFrame([(1, "short one")], "item_id long, text string")
    stages = {
        "clean": lambda d: toxicity.keep_clean(d, labels),
        "one": lambda d: jaccard.keep_one(d, one_an_id=False),
        "leaks": lambda d: decontaminate.remove_contaminated(d, bench),
        "mix": mixing.mix,
        "lines": line_dedup.dedup_lines,
    }
    for name, stage in stages.items():
        plain, out = stage(docs), stage(with_clashes(docs))
        assert out.columns == with_clashes(docs).columns, name
        rows = out.collect()
        assert all(r[c] == "mine" for r in rows for c in NAMES), name
        assert sorted(map(str, plain.collect())) == sorted(str(tuple_of(r, plain.columns)) for r in rows), name


def tuple_of(row, columns):
    from pyspark.sql import Row

    return Row(**{c: row[c] for c in columns})


def test_quality(spark, docs_schema):
    assert held_out(queries.op7_quality(spark, BIG), "quality", BIG) >= 0.97
    labels = spark.createDataFrame([(i, i % 2, 0) for i in range(9)], "doc_id long, quality int, toxic int")
    df = awkward(spark, docs_schema)
    assert quality.quality(with_clashes(df), labels).count() == df.count()
    assert quality.quality(df.limit(0), labels).count() == 0


def test_factorisation_identity():
    rng = np.random.default_rng(0)
    m = quality.FactorisationMachine(np.zeros((0, 0)), 0.3, rng.normal(size=20), rng.normal(size=(20, 4)))
    i, x = np.array([1, 4, 9, 15]), rng.normal(size=4)
    pairs = sum(m.v[i[a]] @ m.v[i[b]] * x[a] * x[b] for a in range(4) for b in range(a))
    assert m.raw(i, x) == pytest.approx(0.3 + m.w[i] @ x + pairs)


@pytest.mark.parametrize("send", [3, 2_000_000])
def test_line_dedup(spark, docs_schema, monkeypatch, send):
    monkeypatch.setattr(line_dedup, "SEND", send)
    monkeypatch.setattr(line_dedup, "ORDER", send)
    r = random.Random(4)
    base = [" ".join(f"w{r.randint(0, 300)}" for _ in range(40)) for _ in range(6)]
    share = " ".join(f"s{i}" for i in range(25))
    texts = []
    for _ in range(40):
        lines = []
        for _ in range(r.randint(0, 5)):
            w = r.choice(base).split()
            for _ in range(r.choice([0, 0, 1, 2])):
                w[r.randrange(len(w))] = f"x{r.randint(0, 10**6)}"
            lines.append(r.choice([" ".join(w), f"{share} {r.random()} " + " ".join(f"y{r.randint(0, 10**6)}" for _ in range(30)), "", "short\tline", f"own {r.random()}"]))
        texts.append("\n".join(lines))
    df = awkward(spark, docs_schema, texts).dropDuplicates(["doc_id"])
    rows = sorted(df.collect(), key=lambda x: (x.doc_id is not None, x.doc_id or 0))
    flat = [(x.doc_id, i, line) for x in rows for i, line in enumerate((x.text or "").split("\n")) if line.encode().split()]
    sets = []
    for *_, line in flat:
        w = line.encode().split()
        sets.append({tuple(w[i : i + 5]) for i in range(max(len(w) - 4, 1))})
    first = closure(range(len(flat)), sets, 80)
    want = {}
    for n, (d, i, _) in enumerate(flat):
        if first[n] != n:
            want.setdefault(d, []).append(i)
    got = {x.doc_id: x for x in line_dedup.line_report(with_clashes(df).drop("n")).collect()}
    assert {d: x.removed for d, x in got.items() if x.n_removed} == {d: ",".join(map(str, v)) for d, v in want.items()}
    assert all(got[x.doc_id].n_lines == sum(bool(s.encode().split()) for s in (x.text or "").split("\n")) for x in rows)
    out = {x.doc_id: x.text for x in line_dedup.dedup_lines(df).collect()}
    for x in rows:
        keep = [s for i, s in enumerate((x.text or "").split("\n")) if i not in want.get(x.doc_id, ())]
        assert (out[x.doc_id] or "") == "\n".join(keep)
    assert line_dedup.line_report(df.limit(0)).count() == 0


def test_posted_tokens_are_dealt_once(spark):
    """What a token's lines have in common is found where they lie, with and without components."""
    rows = [(h, key, 40, 0, key, 0, 0, 0) for key in range(50) for h in (key % 7, 100 + key)]
    met = line_dedup.meeting(spark.createDataFrame(rows, "h long, key long, n int, p int, b0 long, b1 long, b2 long, b3 long"))
    assert sorted((x.h, x.key) for x in met.collect()) == sorted((key % 7, key) for key in range(50))
    comp = spark.createDataFrame([(7, 0), (14, 0)], "node long, component long")
    for g in (line_dedup.with_component(met, None), line_dedup.with_component(met, comp)):
        plan = g.groupBy("h").agg(F.min("g").alias("lo"))._jdf.queryExecution().executedPlan().toString()
        assert "Exchange" not in plan.split("InMemoryTableScan")[0]
    met.unpersist()


KINDS = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def luhn(d):
    t = [int(c) * (2 if i % 2 else 1) for i, c in enumerate(reversed(d))]
    return sum(x - 9 if x > 9 else x for x in t) % 10 == 0


def confirmed(kind, m):
    d = re.sub("[^0-9]", "", m)
    return {"email": True, "ip": all(int(p) <= 255 for p in m.split(".")) if kind == "ip" else False, "card": 16 <= len(d) <= 19 and luhn(d), "phone": 8 <= len(d) <= 15}[kind]


def test_pii(spark):
    r = random.Random(2)
    odd = ["a@b.c_x@d.e", "a@b..c x@y.z. ", "..@a.b", "1.2.3.4.5.6.7.8.9", "1.2.3.400 001.002.003.0004", "4111 1111 1111 1111", "4111-1111-1111-1111-", "+1 (212) 555-1234) +4", "😀 a@b.co 4111111111111111", "a@b.c@d.e", "a@b-.c- d", "1" * 20000, "a." * 20000 + "@b.c", "bank account DE89 3704 0044 0532 0130 00", "your ssn 123456789", "number 123456789", "123456789 is my SSN", "(123456789 (passport)"]
    odd += ["".join(r.choices("a@.1 -+(4_", k=r.randint(1, 40))) for _ in range(400)]
    rows = list(enumerate([*BAD, *odd]))
    got = {x.doc_id: x for x in pii.pii_report(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for i, t in rows:
        spans = {k: [m.span() for m in re.finditer(p, t or "") if confirmed(k, m.group())] for k, p in KINDS.items()}
        s = ",".join(f"{k}:{a}:{b}" for k in KINDS for a, b in spans[k])
        g = got[i]
        assert (g.n_email, g.n_ip, g.n_card, g.n_phone) == tuple(len(spans[k]) for k in KINDS), t
        assert g.base_sha256 == hashlib.sha256(s.encode()).hexdigest() and g.spans.startswith(s), t
    by = {t: got[i].spans for i, t in rows}
    assert "iban:13:40" in by["bank account DE89 3704 0044 0532 0130 00"]
    assert "id:9:18" in by["your ssn 123456789"] and by["number 123456789"] == ""
    assert "id:0:9" in by["123456789 is my SSN"] and "id:1:10" in by["(123456789 (passport)"]


def test_fingerprints(spark, docs_schema, monkeypatch):
    monkeypatch.setattr(fingerprint, "CUT_BYTES", 1)
    r = random.Random(6)
    texts = [" ".join(f"w{r.randint(0, 50)}" for _ in range(r.choice([0, 1, 2, 30, 400, 3000]))) for _ in range(20)]
    df = awkward(spark, docs_schema, texts).dropDuplicates(["doc_id"])
    rows = sorted(df.collect(), key=lambda x: (x.doc_id is None, -(x.doc_id or 0)))
    got = {x.doc_id: x for x in fingerprint.fingerprint_report(with_clashes(df)).collect()}
    assert len(got) == len(rows)
    for i, x in enumerate(rows):
        t, n = x.text or "", rows[(i + 1) % len(rows)].text or ""
        e = t[: len(t) - len(t) // 2] + n[: len(t) // 2]
        g = got[x.doc_id]
        assert g.n_chars == len(t) and g.edited_sha256 == hashlib.sha256(e.encode()).hexdigest()
        assert 0 <= g.near_edited <= 1 and 0 <= g.near_next <= 1
    # The short way for long texts gives what sorting everything gives; order matters, equality holds.
    a = spark.createDataFrame([(1, texts[-1] + " " + " ".join(f"v{i}" for i in range(3000)))], "doc_id long, text string")
    one = fingerprint.fingerprinted(a.withColumn("_t", F.col("text")), "_t", "f").first().f
    monkeypatch.setattr(fingerprint, "MANY", 1 << 30)
    assert fingerprint.fingerprinted(a.withColumn("_t", F.col("text")), "_t", "f").first().f == one
    w = [f"u{i}" for i in range(300)]
    pairs = spark.createDataFrame([(1, " ".join(w)), (2, " ".join(w)), (3, " ".join(w[150:] + w[:150])), (4, " ".join(w[:290] + ["z"] * 10))], "doc_id long, text string")
    f = {x.doc_id: x.f for x in fingerprint.fingerprinted(pairs.withColumn("_t", F.col("text")), "_t", "f").collect()}
    near = lambda p, q: sum(a == b for a, b in zip(f[p], f[q])) / len(f[p])
    assert near(1, 2) == 1 and near(1, 4) > near(1, 3) > 0


def test_occurrence_numbers(spark):
    """Brute force of the fingerprint from Spark's hash of the k-mers."""
    r = random.Random(8)
    text = " ".join(r.choice("a b c d".split()) for _ in range(200))
    df = spark.createDataFrame([(1, text)], "doc_id long, _t string")
    f = fingerprint.fingerprinted(df, "_t", "f").first().f
    w = text.split()
    kmers = [w[i : i + fingerprint.K] for i in range(len(w) - fingerprint.K + 1)]
    h = [x.h & ((1 << 35) - 1) for x in spark.createDataFrame([(i, k) for i, k in enumerate(kmers)], "i int, k array<string>").selectExpr("i", "xxhash64(k) AS h").orderBy("i").collect()]
    seen, numbered = {}, []
    for x in h:
        numbered.append((x, seen.get(x, 0)))
        seen[x] = seen.get(x, 0) + 1
    pairs = spark.createDataFrame([(i, x, n) for i, (x, n) in enumerate(numbered)], "i int, x long, n long").selectExpr("i", "xxhash64(x, n) AS g").orderBy("i").collect()
    bins = {}
    for p in pairs:
        g = p.g & ((fingerprint.BINS << fingerprint.HASH) - 1)
        bins.setdefault(g >> fingerprint.HASH, []).append((g & ((1 << fingerprint.HASH) - 1), p.i + 1))
    want = []
    for b in range(fingerprint.BINS):
        least = sorted(bins.get(b, []))[: fingerprint.PICK]
        want.append([g for g, _ in sorted(least, key=lambda x: x[1])])
    hashed = spark.createDataFrame([(i, x) for i, x in enumerate(want)], "i int, t array<long>").selectExpr("i", "if(size(t) = 0, '-', substr(lower(hex(xxhash64(t))), 1, 8)) AS s").orderBy("i").collect()
    assert f == [x.s for x in hashed]


def test_fit_of_grams_holds_few_copies():
    """The n-grams' table is made on the driver: at most 200 bytes a gram beside its input."""
    import tracemalloc

    import numpy as np

    from chronoagg.llm.toxicity import _U, KneserNeyPair

    r = np.random.default_rng(1)
    lo = np.unique(r.integers(1, 1 << 63, 300_000, dtype=np.uint64))
    hi = np.where(np.arange(len(lo)) % 2, r.integers(1, 1 << 63, len(lo), dtype=np.uint64), _U(0))
    a, b = r.integers(0, 3, len(lo)), r.integers(0, 2, len(lo))
    tracemalloc.start()
    KneserNeyPair.of_counts(hi, lo, a, b, a + b + 1)
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert most < 200 * len(lo)
