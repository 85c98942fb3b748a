"""Each operator against a plain version on small tables that hold every edge case."""

from __future__ import annotations

import collections
import hashlib
import html as entities
import itertools
import random
import re
import zlib

import duckdb
import numpy as np
import pytest

pytest.importorskip("geoagg.llm")

from geoagg.llm import decontamination, exact_dedup, html_extraction, ngram_join, packing, pii, prefix_free, registry, slices, substring_dedup, suffix_dedup, toxicity, url_filters  # noqa: E402
from geoagg.llm.text import window_hashes, word_hashes  # noqa: E402

WORDS = [f"w{k}" for k in range(40)] + ["Été", "the", "The"]
SCHEMA = "doc_id long, text string, lang string, id long, `group` string, h int"


def corpus(seed: int = 1) -> list[tuple]:
    """Nulls, empty and white texts, copies, near copies, shared passages, one long text, repeated rows."""
    rng = random.Random(seed)
    say = lambda n: " ".join(rng.choice(WORDS) for _ in range(n))
    texts = [None, "", " \n\t ", "one", "one two", "One  two"]
    base = say(120)
    texts += [base, base.replace(" ", "\n"), base + " x", base.upper()]
    for k in range(6):  # chains of near copies
        w = base.split()
        w[10 * k + 5] = f"edit{k}"
        texts.append(" ".join(w))
    passage = say(35)
    texts += [f"{say(30)} {passage} {say(20)}" for _ in range(5)]
    texts += ["ab " * 150, "ab " * 90, "x" * 700, passage, say(4000)]
    texts += [say(rng.randint(1, 60)) for _ in range(20)]
    # Complementary Thue-Morse strings collide under any polynomial hash modulo a power of two.
    morse = "".join("ab"[bin(k).count("1") & 1] for k in range(2048))
    other = morse.translate(str.maketrans("ab", "ba"))
    texts += [f"{morse} u v", f"{other} u v", f"m {morse} m", " ".join(morse), " ".join(other)]
    rows = [(k, t, "en", 1, "g", 2) for k, t in enumerate(texts)]
    # One id for several texts, null ids, and ids at the end of the range.
    again = [(5, say(40)), (5, f"{say(10)} {passage}"), (None, say(50)), (None, f"{passage} {say(9)}"), (None, None), (-(2**63), say(30)), (-(2**63) + 1, base), (2**63 - 1, base + " y")]
    return [*rows, rows[6], *((k, t, "en", 1, "g", 2) for k, t in again)]


def order(k):
    """Ids in order, a null id first."""
    return (k is not None, k or 0)


@pytest.fixture(scope="module")
def docs(spark):
    rows = corpus()
    return rows, spark.createDataFrame(rows, SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def found(df) -> list[tuple]:
    return sorted((tuple(r) for r in df.collect()), key=repr)


def same(df, want) -> None:
    assert found(df) == sorted(want, key=repr)


LOWER = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))


@pytest.mark.parametrize(("n", "num", "leaf"), [(3, 90, 3000), (5, 80, 3000), (3, 90, 2)])
def test_ngram_join(docs, none, n, num, leaf):
    rows, df = docs
    same(ngram_join.jaccard_components(df, n, num, 100, leaf_points=leaf), linked(rows, n, num))
    assert found(ngram_join.jaccard_components(none)) == []


def linked(rows, n, num):
    sets = []
    for _, text, *_ in rows:
        w = (text or "").encode().translate(LOWER).split()
        sets.append(frozenset(tuple(w[i : i + n]) for i in range(len(w) - n + 1)) if len(w) >= n else frozenset([tuple(w)] if w else []))
    part = list(range(len(rows)))
    for a, b in itertools.combinations(range(len(rows)), 2):
        if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= num * len(sets[a] | sets[b]):
            x, y = part[a], part[b]
            part = [x if v == y else v for v in part]
    least = {}
    for (k, *_), v in zip(rows, part, strict=True):
        least[v] = min(least.get(v, k), k, key=order)
    return [(k, len(s), least[v]) for (k, *_), s, v in zip(rows, sets, part, strict=True)]


def test_ngram_join_settles_a_dense_cluster_in_leaves(spark):
    """Near copies of one text over many leaves, with outliers that link only to a few of them."""
    rng = random.Random(8)
    base = [f"t{k}" for k in range(300)]
    texts = []
    for _ in range(120):
        w = list(base)
        for _ in range(3):
            w[rng.randrange(300)] = f"e{rng.randrange(10**6)}"
        texts.append(" ".join(w))
    far = list(base)
    for step in range(6):  # a chain that leaves the group
        for _ in range(5):
            far[rng.randrange(300)] = f"c{rng.randrange(10**6)}"
        texts.append(" ".join(far))
    rows = list(enumerate(texts))
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    same(ngram_join.jaccard_components(df, 3, 90, 100, leaf_points=10), linked(rows, 3, 90))


def test_edges_of_near_copies_grow_with_documents_not_with_groups(spark):
    """Rows of the forest a document, for groups of 20 to 500 near copies."""
    from geoagg.llm import common

    per_document = []
    for size in (20, 100, 500):
        rng = random.Random(size)
        rows = []
        for group in range(500 // size):
            base = [f"g{group}t{k}" for k in range(400)]
            for _ in range(size):
                w = list(base)
                for _ in range(3):
                    w[rng.randrange(400)] = f"e{rng.randrange(10**9)}"
                rows.append((len(rows), " ".join(w)))
        made, plain = [], common.Scratch.keep

        def keep(self, df, name, rows=None, made=made, plain=plain):
            out = plain(self, df, name, rows)
            if name == "cluster-0":
                made.append(out.count())
            return out

        common.Scratch.keep = keep
        try:
            out = ngram_join.jaccard_components(spark.createDataFrame(rows, "doc_id long, text string").repartition(4), 5, 80, 100)
            assert len({r.component_id for r in out.collect()}) == 500 // size
        finally:
            common.Scratch.keep = plain
        per_document.append(made[0] / len(rows))
    assert max(per_document) < 2 and per_document[-1] < 1.5 * per_document[0], per_document


def test_chains_of_shared_passages_are_not_compared_leaf_by_leaf(spark):
    """Long texts of which each shares passages with a few others: one cluster of blocks, hardly a link in it."""
    from geoagg.llm import common

    moved = []
    for size in (60, 240):
        rng = random.Random(size)
        say = lambda n: [f"v{rng.randrange(10**9)}" for _ in range(n)]  # noqa: B023, E731
        passages = [say(50) for _ in range(3 * size // 4)]
        places = [k for k in range(len(passages)) for _ in range(4)]
        rng.shuffle(places)
        texts = [sum((passages[k] for k in places[3 * d : 3 * d + 3]), say(250)) for d in range(size)]
        for k in range(5):  # near copies, which link
            w = list(texts[k])
            w[7 * k + 9] = "edit"
            texts.append(w)
        rows = [(k, " ".join(w)) for k, w in enumerate(texts)]
        made, plain = collections.Counter(), common.Scratch.keep

        def keep(self, df, name, rows=None, made=made, plain=plain):
            out = plain(self, df, name, rows)
            made[name] += out.count()
            return out

        common.Scratch.keep = keep
        try:
            df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
            same(ngram_join.jaccard_components(df, 5, 60, 100, leaf_points=8), linked(rows, 5, 60))
        finally:
            common.Scratch.keep = plain
        assert made["large"], "no cluster of more than a leaf"
        moved.append(made["rest"])
    assert moved[1] <= 4 * moved[0] + 240, moved


def test_texts_of_many_leaves_are_moved_in_rounds(spark, monkeypatch):
    """Chained long texts that could not be clustered anew: many leaves meet, but only some of them in a round."""
    from geoagg.llm import common

    rng = random.Random(60)
    say = lambda n: [f"v{rng.randrange(10**9)}" for _ in range(n)]
    passages = [say(50) for _ in range(45)]
    places = [k for k in range(45) for _ in range(4)]
    rng.shuffle(places)
    texts = [sum((passages[k] for k in places[3 * d : 3 * d + 3]), say(250)) for d in range(60)]
    texts += [[*texts[k][:20], "edit", *texts[k][21:]] for k in range(5)]
    rows = [(k, " ".join(w)) for k, w in enumerate(texts)]
    names, plain = [], common.Scratch.keep

    def keep(self, df, name, rows=None):
        names.append(name)
        return plain(self, df, name, rows)

    monkeypatch.setattr(common.Scratch, "keep", keep)
    monkeypatch.setattr(ngram_join, "refined", lambda points, *_: points)
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    same(ngram_join.jaccard_components(df, 5, 60, 100, leaf_points=8), linked(rows, 5, 60))
    assert len([x for x in names if x.startswith("links-pairs-")]) > 1, names


def test_components_in_one_task_equal_those_in_many(spark, monkeypatch):
    from geoagg.llm import common

    rng = random.Random(6)
    pairs = [(rng.randrange(400), rng.randrange(400)) for _ in range(250)]
    edges = spark.createDataFrame(pairs, "a long, b long").repartition(5)
    found = []
    for most in (0, 500_000):
        monkeypatch.setattr(common, "SETTLED_EDGES", most)
        found.append(sorted(map(tuple, common.components(edges, common.Scratch(spark, f"c{most}"), "c").collect())))
    assert found[0] == found[1] and found[0]


def test_the_dealt_forest_has_few_rows_a_vertex(spark, monkeypatch):
    """Too many edges for one task: 200 vertices linked to each of 20 hubs."""
    from geoagg.llm import common

    monkeypatch.setattr(common, "SETTLED_EDGES", 0)
    made, plain = {}, common.Scratch.keep

    def keep(self, df, name, rows=None):
        out = plain(self, df, name, rows)
        made[name] = out.count()
        return out

    monkeypatch.setattr(common.Scratch, "keep", keep)
    edges = spark.createDataFrame([(hub, 100 + v) for hub in range(20) for v in range(200)], "a long, b long").repartition(4)
    assert {r.component for r in common.components(edges, common.Scratch(spark, "dealt"), "c").collect()} == {0}
    assert made["c-0"] < 2 * 220, made


def test_rarest_tokens_meet():
    """Any two sets that link share one of their rarest tokens, whatever the counts."""
    rng = np.random.default_rng(4)
    for num in (60, 80, 90):
        rule = ngram_join.Rule(num, 100)
        for _ in range(300):
            size = int(rng.integers(1, 300))
            a = rng.integers(0, 1 << 63, size).astype(np.uint64)
            cut = int(rng.integers(0, max(1, size * (100 - num) // 90) + 1))
            b = np.concatenate([a[cut:], rng.integers(0, 1 << 63, int(rng.integers(0, cut + 1))).astype(np.uint64)])
            a, b = np.unique(a), np.unique(b)
            both = np.intersect1d(a, b).size
            if b.size and 100 * both >= num * (a.size + b.size - both):
                counts = rng.integers(0, 3, 1 << 10)
                x, y = (rule.rarest(s, counts[(s >> np.uint64(53)).astype(int)]) for s in (a, b))
                assert np.intersect1d(x, y).size


def test_packed_cell_counts(spark):
    """Counts of cells from 0 to 15 and above, as they are packed, moved and looked up."""
    rng = np.random.default_rng(5)
    hashes = rng.integers(0, 1 << 64, 3000, np.uint64)
    hashes[1000:] = hashes[rng.integers(0, 400, 2000)]
    rows = [(int(h),) for h in hashes.view(np.int64)]
    bits = 18

    def read(batch):
        yield batch.column(0).to_numpy().view(np.uint64)

    table = ngram_join.cell_counts(spark.createDataFrame(rows, "h long").repartition(3), read, bits)
    want = np.minimum(np.bincount((hashes >> np.uint64(64 - bits)).astype(int), minlength=1 << bits), 15)
    assert (ngram_join.looked_up(table, np.arange(1 << bits, dtype=np.uint64) << np.uint64(64 - bits)) == want).all()


def test_ngram_block_keys_meet():
    """Any two sets that link share a block key, whatever their sizes."""
    rng = np.random.default_rng(3)
    for num in (80, 90):
        rule = ngram_join.Rule(num, 100)
        for _ in range(300):
            size = int(rng.integers(1, 400))
            a = rng.integers(0, 1 << 63, size).astype(np.uint64)
            cut = int(rng.integers(0, max(1, size * (100 - num) // 90) + 1))
            b = np.concatenate([a[cut:], rng.integers(0, 1 << 63, int(rng.integers(0, cut + 1))).astype(np.uint64)])
            a, b = np.unique(a), np.unique(b)
            both = np.intersect1d(a, b).size
            if b.size and 100 * both >= num * (a.size + b.size - both) and both < max(a.size, b.size):
                assert np.intersect1d(rule.keys(a), rule.keys(b)).size
                heavy = rng.random(1 << ngram_join.CELL_BITS) < rng.choice([0.0, 0.3, 0.9, 1.0])
                assert np.intersect1d(rule.keys(a, heavy), rule.keys(b, heavy)).size


def test_exact_dedup(docs, none):
    rows, df = docs
    groups = collections.defaultdict(list)
    for k, text, *_ in rows:
        groups[re.sub(r"[\x20\x09-\x0D]", "", text or "")].append((-len(text or ""), k))
    want = []
    for norm, members in groups.items():
        keep = min(members, key=lambda m: (m[0], order(m[1])))[1]
        want += [(k, keep, len(members), k == keep, hashlib.sha256(norm.encode()).hexdigest()) for _, k in members]
    same(exact_dedup.exact_groups(df).drop("bucket"), want)
    same(exact_dedup.exact_groups(df, capacity=2).drop("bucket"), want)
    assert found(exact_dedup.exact_groups(none)) == []


def test_directory_doubles_only_where_full(spark):
    low = spark.range(3000).selectExpr("shiftrightunsigned(xxhash64(id), 30) AS h")  # all below 2**34
    index = spark.range(40).selectExpr("xxhash64(id) AS h").union(low).union(spark.range(5000).selectExpr("7L AS h"))
    slots = exact_dedup.directory(index, 300)
    assert sum(2.0**-d for d, _ in slots) == 1  # the whole key space, once
    deep = [d for d, _ in slots]
    assert max(deep) > 30 and min(deep) == 1  # beyond any fixed depth, and only there
    owned = exact_dedup.with_bucket(index, slots)
    sizes = {r["bucket"]: r["n"] for r in owned.groupBy("bucket").agg({"h": "count"}).withColumnRenamed("count(h)", "n").collect()}
    assert None not in sizes and len(sizes) >= 10
    assert owned.groupBy("h").agg({"bucket": "min"}).count() == owned.select("h", "bucket").distinct().count()


def test_exact_groups_fall_to_owner_tasks(spark, docs):
    """After the shuffle by bucket no other exchange: one task aggregates a bucket's chains."""
    _, df = docs
    text = []
    real = exact_dedup.Scratch.keep

    def keep(self, frame, name, rows=None):
        if name == "groups":
            text.append(frame._jdf.queryExecution().executedPlan().toString())
        return real(self, frame, name, rows)

    exact_dedup.Scratch.keep = keep
    try:
        exact_dedup.exact_groups(df, capacity=2)
    finally:
        exact_dedup.Scratch.keep = real
    assert text[0].count("Exchange hashpartitioning") == 1 and "hashpartitioning(bucket" in text[0]
    assert "Python" not in text[0] and "Arrow" not in text[0]


def windows_removed(rows, width):
    first: dict[tuple, tuple] = {}
    split = [(order(k), (text or "").encode().split()) for k, text, *_ in rows]
    for k, w in split:
        for p in range(len(w) - width + 1):
            key = tuple(w[p : p + width])
            first[key] = min(first.get(key, (k, p)), (k, p))
    out = []
    for (k, *_), (own, w) in zip(rows, split, strict=True):
        hit = [0] * len(w)
        for p in range(len(w) - width + 1):
            if first[tuple(w[p : p + width])] < (own, p):
                hit[p : p + width] = [1] * width
        out.append((k, len(w), sum(hit), hashlib.sha256(b" ".join(x for x, h in zip(w, hit, strict=True) if not h)).hexdigest()))
    return out


@pytest.mark.parametrize(("width", "shortest"), [(2, 5), (3, 1), (7, 2), (20, 5), (20, 1)])
def test_substring_dedup(docs, none, width, shortest, monkeypatch):
    rows, df = docs
    monkeypatch.setattr(slices, "SLICE", 3000)
    same(substring_dedup.substring_dedup(df, width, shortest=shortest), windows_removed(rows, width))
    assert found(substring_dedup.substring_dedup(none)) == []


def test_levels_double_and_stop_when_no_candidate_survives(spark, monkeypatch):
    assert substring_dedup.Levels(20, 5, False).lengths == [5, 10, 20]
    assert substring_dedup.Levels(13, 2, False).lengths == [2, 4, 7, 13]
    turns = []
    monkeypatch.setattr(slices, "_asks", lambda q, turn, r, real=slices._asks: turns.append(turn) or real(q, turn, r))
    words = lambda seed: " ".join(f"{seed}x{k}" for k in range(50))
    df = spark.createDataFrame([(1, words("a")), (2, words("b"))], "doc_id long, text string")
    assert [r.n_removed for r in substring_dedup.substring_dedup(df).collect()] == [0, 0]
    assert turns == [0]


def test_slices_are_never_shuffled(spark, docs, none):
    _, df = docs
    plan = substring_dedup.substring_dedup(df)._jdf.queryExecution().executedPlan().toString()
    joined = plan[plan.index("Join") :]
    assert "Bucketed: true" in joined and not re.search(r"Exchange[^\n]*\n[^\n]*data#", joined)
    assert not [t for t in spark.catalog.listTables() if t.name.startswith("geoagg_")]


@pytest.mark.parametrize("width", [8, 50, 200])
def test_suffix_dedup(docs, none, width, monkeypatch):
    rows, df = docs
    monkeypatch.setattr(slices, "SLICE", 3000)
    texts = [(k, (t or "").encode()) for k, t, *_ in rows]
    seen = collections.Counter(b[p : p + width] for _, b in texts for p in range(len(b) - width + 1))
    want = []
    for k, b in texts:
        hit = np.zeros(len(b), bool)
        for p in range(len(b) - width + 1):
            if seen[b[p : p + width]] > 1:
                hit[p : p + width] = True
        kept = np.frombuffer(b, np.uint8)[~hit].tobytes()
        want.append((k, len(b), int(hit.sum()), int(hit[:1].sum() + (hit[1:] & ~hit[:-1]).sum()), hashlib.sha256(kept).hexdigest()))
    same(suffix_dedup.suffix_dedup(df, width), want)
    assert found(suffix_dedup.suffix_dedup(none)) == []


def test_corpus_order_is_the_order_of_all_suffixes(monkeypatch):
    rng = random.Random(1)
    for _ in range(150):
        texts = [bytes(rng.choice(b"ab") for _ in range(rng.randint(0, 60))) for _ in range(rng.randint(1, 5))]
        texts += [b"x" * rng.randint(1, 80), texts[0] + texts[-1]][: rng.randint(0, 2)]
        monkeypatch.setattr(prefix_free, "SPACING", rng.choice([2, 5, 24]))
        data, offsets = np.frombuffer(b"".join(texts), np.uint8), np.cumsum([0, *map(len, texts)])
        suffix = lambda i, texts=texts, offsets=offsets: (k := int(np.searchsorted(offsets, i, "right")) - 1, texts[k][i - offsets[k] :])[1]
        own = [suffix(i) for i in prefix_free.corpus_order(data, offsets)]
        assert own == sorted(own) and len(own) == data.size
        width = rng.choice([3, 8, 13])
        wins = [suffix(i)[:width] if len(suffix(i)) >= width else None for i in range(data.size)]
        count = collections.Counter(wins)
        assert prefix_free.repeated_windows(data, offsets, width).tolist() == [w is not None and count[w] > 1 for w in wins]


def test_kept_text_is_returned(docs):
    rows, df = docs
    out = substring_dedup.substring_dedup(df, 20, with_text=True).where("n_removed = 0 and doc_id = 3").collect()
    assert [bytes(r.kept) for r in out] == [b"one"]
    out = suffix_dedup.suffix_dedup(df, 200, with_text=True).where("n_removed = 0 and doc_id = 3").collect()
    assert [bytes(r.kept) for r in out] == [b"one"]


def test_hashes_tell_apart_what_polynomial_ones_do_not():
    for size in (1024, 4096):
        morse = bytes(b"ab"[bin(k).count("1") & 1] for k in range(size))
        other = morse.translate(bytes.maketrans(b"ab", b"ba"))
        data, offsets = np.frombuffer(morse + other, np.uint8), np.array([0, size, 2 * size])
        for lane in (0, 1):
            assert np.unique(word_hashes(data, offsets, lane=lane)[0]).size == 2
            symbols = np.frombuffer(morse + other, np.uint8).astype(np.uint64)
            assert np.unique(window_hashes(symbols, size, lane)[[0, size]]).size == 2
        starts = packing.same_chunks(data, offsets[:-1], offsets[1:])[1]
        assert starts[0] != starts[1]


ITEM = re.compile(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def test_decontamination(spark, docs, none):
    rows, df = docs
    source = next(t for _, t, *_ in rows if t and len(t.split()) == 35)
    items = [(1, source), (10, "One TWO"), (2, None), (3, ""), (4, " ".join(source.split()[5:20])), (4, "zzz"), (None, source[:60])]
    bench = spark.createDataFrame(items, "item_id long, text string")
    wins = collections.defaultdict(set)
    for i, t in items:
        w = ITEM.findall((t or "").encode().translate(LOWER))
        n = min(10, len(w))
        for p in range(len(w) - n + 1 if n else 0):
            wins[tuple(w[p : p + n])].add("null" if i is None else str(i))
    want = []
    for k, t, *_ in rows:
        w, own = ITEM.findall((t or "").encode().translate(LOWER)), set()
        hit = [0] * len(w)
        for n in {len(x) for x in wins}:
            for p in range(len(w) - n + 1):
                key = tuple(w[p : p + n])
                if key in wins:
                    hit[p : p + n] = [1] * n
                    own |= wins[key]
        want.append((k, len(w), sum(hit), len(own), hashlib.sha256(",".join(sorted(own)).encode()).hexdigest(), any(hit)))
    same(decontamination.contamination(df, bench), want)
    assert found(decontamination.contamination(none, bench)) == []
    assert not any(r[5] for r in found(decontamination.contamination(df, bench.where("false"))))


def test_decontamination_in_blocks(docs, spark, monkeypatch):
    _, df = docs
    bench = spark.createDataFrame([(k, f"w{k} w{k + 1}") for k in range(12)], "item_id long, text string")
    whole = found(decontamination.contamination(df, bench, 2))
    monkeypatch.setattr(decontamination, "BLOCK_BYTES", 12)
    assert found(decontamination.contamination(df, bench, 2)) == whole


def test_packed_arrays_come_back_also_when_empty():
    for n in (0, 1, 7):
        columns = [np.arange(n).astype(k) for k in (np.uint64, np.int32, np.uint8)]
        assert all((a == b).all() and a.dtype == b.dtype for a, b in zip(columns, slices.unpacked(slices.packed(*columns), np.uint64, np.int32, np.uint8), strict=True))


def test_decontamination_of_documents_without_words(spark):
    docs = spark.createDataFrame([(1, None), (2, ""), (3, " -- ")], "doc_id long, text string").coalesce(1)
    for bench in ([(7, "a b")], [(7, None)], []):
        out = decontamination.contamination(docs, spark.createDataFrame(bench, "item_id long, text string"))
        assert [tuple(r)[:4] for r in out.orderBy("doc_id").collect()] == [(k, 0, 0, 0) for k in (1, 2, 3)]


def test_documents_without_text(spark):
    """Tables of nothing but null, empty and white texts have a result in every operator."""
    from geoagg import _tokenizer_assets

    texts = [None, "", " \n "]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").coalesce(1)
    first = lambda df, n: [tuple(r)[1:n] for r in df.orderBy("doc_id").collect()]
    assert first(ngram_join.jaccard_components(docs), 3) == [(0, 0), (0, 1), (0, 2)]
    assert first(exact_dedup.exact_groups(docs), 4) == [(2, 3, False), (2, 3, False), (2, 3, True)]
    assert first(substring_dedup.substring_dedup(docs), 3) == [(0, 0)] * 3
    assert first(suffix_dedup.suffix_dedup(docs), 4) == [(0, 0, 0), (0, 0, 0), (3, 0, 0)]
    assert first(pii.personal_data(docs).select("doc_id", "spans"), 2) == [("",)] * 3
    assert [len(packing.encode(np.frombuffer((t or "").encode(), np.uint8), np.array([0, len(t or "")]), str(_tokenizer_assets.path("byte_bpe_50k.json")))[0]) for t in texts] == [1, 1, 4]
    labels = spark.createDataFrame([], "doc_id long, toxic int")
    assert len(first(toxicity.toxicity_scores(docs, toxicity.fit(docs, labels)), 2)) == 3


def test_proximity(spark):
    d = spark.createDataFrame([(1, "alpha beta gap gamma"), (2, "alpha x y z beta gamma")], "doc_id long, text string")
    b = spark.createDataFrame([(7, "alpha beta gamma")], "item_id long, text string")
    assert [r.contaminated for r in decontamination.contamination(d, b, 3).orderBy("doc_id").collect()] == [False, False]
    assert [r.contaminated for r in decontamination.contamination(d, b, 3, slop=1).orderBy("doc_id").collect()] == [True, False]


def test_stored_index_holds_postings_and_is_searched_without_the_texts(spark, tmp_path):
    path = f"{tmp_path}/docs"
    spark.createDataFrame([(1, "a b a"), (2, None), (3, "b c")], "doc_id long, text string").coalesce(1).write.parquet(path)
    scratch = decontamination.Scratch(spark, "test")
    index = decontamination.build_index(spark.read.parquet(path), scratch)
    assert sorted(r.positions for r in decontamination.postings(index).collect()) == [[0, 2], [1, 3], [4]]
    plan = decontamination.search(index, spark.createDataFrame([(7, "b")], "item_id long, text string"), scratch)
    assert [r.n_hit for r in plan.orderBy("doc_id").collect()] == [1, 0, 1]
    assert path not in plan._jdf.queryExecution().executedPlan().toString()


def test_toxicity(spark, none):
    rng = random.Random(5)
    rows, labels = [], []
    for k in range(1200):
        bad = rng.random() < 0.2
        w = [rng.choice(WORDS) for _ in range(30)]
        if bad:
            w[rng.randrange(30)] = rng.choice(["nasty", "awful"])
        rows.append((k, " ".join(w), "en", 1, "g", 2))
        labels.append((k, int(bad)))
    rows += [(2000, None, None, None, None, None), (2001, "", "", 0, "", 0), (None, "nasty", "en", 1, "g", 2)]
    df, lab = spark.createDataFrame(rows, SCHEMA), spark.createDataFrame([*labels, (5, None), (2001, 7), (None, 1)], "doc_id long, toxic int")
    out = toxicity.toxicity_scores(df, toxicity.fit(df, lab)).collect()
    assert len(out) == len(rows)
    truth = dict(labels)
    held = [(r.score, truth[r.doc_id]) for r in out if r.doc_id in truth and zlib.crc32(str(r.doc_id).encode()) % 4 == 2]
    assert min(s for s, y in held if y) > max(s for s, y in held if not y)
    assert all(0 <= r.score <= 1 for r in out)
    assert found(toxicity.toxicity_scores(none, toxicity.fit(none, lab))) == []


def test_ftrl_equals_a_plain_loop():
    """Coordinate by coordinate, in the textbook's order of steps."""
    rng = random.Random(3)
    rows = [(int(rng.random() < 0.3), np.array(sorted(rng.sample(range(16), rng.randint(1, 6))), np.int32)) for _ in range(200)]
    rates = toxicity.Rates(0.7, 1.5, 0.8, 0.4)
    w, bias = toxicity.fit_ftrl(rows, 4, rates, epochs=2)
    z, n, zb, nb = [0.0] * 16, [0.0] * 16, 0.0, 0.0
    share = sum(y for y, _ in rows) / len(rows)
    start = np.log(share / (1 - share))
    weight = lambda i: 0.0 if abs(z[i]) <= rates.l1 else -(z[i] - np.sign(z[i]) * rates.l1) / ((rates.beta + n[i] ** 0.5) / rates.alpha + rates.l2)
    intercept = lambda: start - zb / ((rates.beta + nb**0.5) / rates.alpha)
    for _ in range(2):
        for y, x in rows:
            old = {i: weight(i) for i in x.tolist()}
            b = intercept()
            g = 1 / (1 + np.exp(-(sum(old.values()) + b))) - y
            for i, v in old.items():
                z[i] += g - ((n[i] + g * g) ** 0.5 - n[i] ** 0.5) / rates.alpha * v
                n[i] += g * g
            zb += g - ((nb + g * g) ** 0.5 - nb**0.5) / rates.alpha * (b - start)
            nb += g * g
    assert np.allclose(w, [weight(i) for i in range(16)]) and np.isclose(bias, intercept())
    assert (w == 0).any() and (w != 0).any()


def test_features_are_words_pairs_and_skip_pairs():
    data = np.frombuffer(b"a b c da b", np.uint8)
    doc, feature = toxicity.pairs_of(data, np.array([0, 7, 10]), 20)
    count = collections.Counter(doc.tolist())
    assert count == {0: 4 + 3 + 2, 1: 2 + 1}
    both = collections.defaultdict(set)
    for d, f in zip(doc.tolist(), feature.tolist(), strict=True):
        both[d].add(f)
    assert len(both[0] & both[1]) == 3  # a, b, and the pair of them


def test_settings_are_chosen_without_the_held_out_fold(spark):
    rng = random.Random(9)
    rows = [(k, " ".join(rng.choice(WORDS) for _ in range(8)) + (" nasty" if k % 5 == 0 else "")) for k in range(400)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    label = lambda wrong: spark.createDataFrame([(k, int(k % 5 == 0) if zlib.crc32(str(k).encode()) % 4 != 2 else wrong(k)) for k, _ in rows], "doc_id long, toxic int")
    a, b = (toxicity.fit(df, label(f)) for f in (lambda k: int(k % 5 == 0), lambda k: int(k % 5 != 0)))
    assert np.array_equal(a[0], b[0]) and a[1] == b[1]


def test_url_filters(spark):
    urls = [None, "", "no scheme", "http://WWW.Example.com/en/x?y#z", "https://a.example.com/en/", "http://example.com/enx", "http://b.net/es/1", "ftp://b.net/fr", "http://com/", "http://xcom/", "a://b://c/d", "http://q.net?es/", "http://example.com/en/"] * 2
    pages = spark.createDataFrame([(k, u, "x", "y") for k, u in enumerate(urls)], "page_id long, url string, rule string, host string")
    got = found(url_filters.judge(pages, url_filters.RULES))
    want = []
    for k, u in enumerate(urls):
        rest = u.split("://", 1)[1] if u and "://" in u else ""
        host = re.match(r"[^/?#]*", rest)[0]
        path = re.match(r"[^?#]*", rest[len(host) :])[0]
        host = host.lower()
        fits = [(len(h + p), h + p, v) for v, h, p in url_filters.RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
        best = max(fits, default=(0, None, "allow"))
        want.append((k, host, path, best[1], best[2]))
    assert got == sorted(want, key=repr)
    assert {r.verdict for r in url_filters.judge(pages, []).collect()} == {"allow"}
    assert found(url_filters.judge(pages.where("false"), url_filters.RULES)) == []


def test_html_extraction_on_composed_and_given_pages(spark, sf):
    trees, rng = html_extraction.model(), random.Random(99)
    good = 0
    for _ in range(100):
        page, spans = html_extraction.composed_page(rng)
        inner = html_extraction.Page("<div>" + "".join(page[a:b] for a, b in spans) + "</div>")
        good += html_extraction.extract([page], trees)[0] == inner.text(np.ones(len(inner.tag), bool))
    assert good >= 95
    pages = duckdb.sql(f"SELECT html FROM '{sf}/pages.parquet'").fetchall()
    for (page,), got in zip(pages, html_extraction.extract([p for (p,) in pages], trees), strict=True):
        article = re.search(r"<article>(.*?)</article>", page, re.S)[1]
        blocks = [" ".join(entities.unescape(re.sub(r"<[^>]*>", " ", b)).split()) for b in re.split(r"</?(?:p|h1)>", article)]
        assert got == "\n".join(b for b in blocks if b)


PROSE = "The river ran slowly past the old mill, and nobody in the village seemed to mind."
BODY = f"<h1>Title here</h1><p>{PROSE} {PROSE}</p><p>{PROSE}</p>"


@pytest.mark.parametrize(
    "page",
    [
        f'<div class="m"><a href="/">Home</a></div><div class="story-share widget">{BODY}</div><div class="f">Copyright us</div>',
        f'<div class="a1"><ul><li><a href="/">Home</a></li><li><a href="/x">News</a></li></ul></div><div class="a2">{BODY}</div><div class="a3">&copy; 2024 us</div>',
        f'<table><tr><td><a href="/">Home</a> <a href="/n">News</a></td><td>{BODY}</td></tr></table>',
        f'<header><a href="/">Site</a></header><section id="x9">{BODY}</section><aside><h3>More</h3><ul><li><a href="/q">q</a></li></ul></aside><footer>&copy; us</footer>',
        f'<div><div><div class="nav"><a href="/">Home</a></div></div><div><div><div>{BODY}</div></div></div></div>',
    ],
)
def test_html_templates_that_training_has_not_seen(page):
    got = html_extraction.extract([f"<html><body>{page}</body></html>"], html_extraction.model())
    assert got == [f"Title here\n{PROSE} {PROSE}\n{PROSE}"]


def test_html_edges(spark):
    odd = [None, "", "plain", "<", "<p", "<!-- open", "</div></p>", "<div " * 300, "<b>" * 3000 + "x", "<article><p>a &amp; b&nbsp;c<p>d<br>e</article>", "<script>if (a<b) x()</script>"]
    df = spark.createDataFrame([(k, "u", h, "x") for k, h in enumerate(odd)] + [(None, None, None, None)], "page_id long, url string, html string, text string")
    out = {r.page_id: r for r in html_extraction.main_text(df).collect()}
    assert len(out) == len(odd) + 1
    assert out[9].text == "a & b c\nd e" and out[9].n_chars == 11
    assert found(html_extraction.main_text(df.where("false"))) == []


def plain_spans(t):
    out = [(m.start(), 0, m.end()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)]
    out += [(m.start(), 1, m.end()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(x) <= 255 for x in m.group().split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t):
        digits = re.sub("[ -]", "", m.group())
        if 14 <= len(digits) <= 19 and pii.luhn(digits):
            out.append((m.start(), 2, m.end()))
    out += [(m.start(), 3, m.end()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t) if 10 <= len(re.findall("[0-9]", m.group())) <= 15]
    return sorted(out)


def test_pii_base_spans_equal_the_patterns():
    rng = random.Random(2)
    parts = ["a", "b.", "@", "1", "2", "55", ".", "-", " ", "+", "(", "é", "_", "%", "255", "256", "4242424242424242", "x@y.z"]
    for _ in range(4000):
        text = "".join(rng.choice(parts) for _ in range(rng.randint(1, 25)))
        assert pii.base_spans(text) == plain_spans(text)


def test_pii(spark, docs, none):
    texts = [None, "", "mail bob@x.org now", "ip 1.2.3.4", "card 4242 4242 4242 4242", "+1 (555) 123-4567", *[f"set password=ab12cd34ef56ab{k:02d} please" for k in range(30)], *[f"in {1900 + k} there were {k} of them" for k in range(60)]]
    df = spark.createDataFrame([(k, t, "x") for k, t in enumerate(texts)], "doc_id long, text string, spans string")
    out = {r.doc_id: r for r in pii.personal_data(df).collect()}
    for k, t in enumerate(texts):
        base = plain_spans(t or "")
        text = ",".join(f"{pii.KINDS[kind]}:{s}:{e}" for s, kind, e in base)
        assert out[k].base_sha256 == hashlib.sha256(text.encode()).hexdigest()
        assert set(text.split(",")) <= {*out[k].spans.split(","), ""}
    assert "secret:13:29" in out[6].spans
    assert out[40].spans == ""
    assert found(pii.personal_data(none)) == []


def test_pii_secrets_with_few_digits_and_padding(spark):
    plain = [*(f"set password=ab12cd34ef56ab{k:02d} please" for k in range(30)), *(f"in {1900 + k} there were {k} of them" for k in range(60)), "plain x=1 and width=20 there"]
    values = ["password=hunter22", "pwd=correcthorse", "token=QUJDREVGMTIzNDU2Nzg5MA==", "password: correcthorse", "secret= hunter2", "key=a=b=c2"]
    texts = [*plain, *(f"the {v} stands here" for v in values)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    out = {r.doc_id: r.spans for r in pii.personal_data(df).collect()}
    for k, v in enumerate(values, len(plain)):
        at = 4 + re.search(r"[:=] ?", v).end()
        assert out[k] == f"secret:{at}:{4 + len(v)}", v
    assert {out[k] for k in range(30, len(plain))} == {""}


def test_pii_added_spans_against_planted_ones(spark):
    """Precision and recall of the spans beyond the base patterns, and classes on the right side."""
    rng = random.Random(6)
    text = lambda n, signs: "".join(rng.choice(signs) for _ in range(n))
    hexa, digit, alnum = "0123456789abcdef", "0123456789", "ABCDEFGHJKLMNPQRSTUVWXYZabcdefghjkmnpqrstuvwxyz23456789"
    planted = [lambda: ('token = "', text(40, hexa) + "a1", '"###'), lambda: ("password=", text(12, alnum) + "7", ""), lambda: ("api_key: ", text(24, alnum) + "9", ","), lambda: ("secret='", text(32, hexa) + "b2", "'"), lambda: ("auth=", text(21, alnum) + "4Q==", ".")]
    decoys = [lambda: f"version {rng.randint(1, 9)}.{rng.randint(0, 9)}", lambda: f"in {rng.randint(1900, 2030)}", lambda: f"order {next(x for x in iter(lambda: text(16, digit), '') if not pii.luhn(x))}", lambda: f"page {rng.randint(1, 400)}", lambda: f"width={rng.randint(1, 99)}", lambda: "CC BY-NC 4.0.", lambda: f"{rng.randint(2, 99)} of them"]
    base = [lambda: f"{text(6, 'abcdef')}@mail.example.org", lambda: ".".join(str(rng.randint(1, 255)) for _ in range(4)), lambda: "4242424242424242", lambda: "+1 (555) 123-4567"]
    rows, want = [], set()
    for k in range(900):
        parts, kind = [" ".join(rng.choice(["the", "river", "Été", "runs"]) for _ in range(5))], k % 3
        if kind == 0:
            before, value, after = rng.choice(planted)()
            at = len(parts[0]) + 1 + len(before)
            want.add((k, at, at + len(value)))
            parts.append(before + value + after)
        else:
            parts.append(rng.choice(decoys if kind == 1 else base)())
        rows.append((k, " ".join([*parts, "and so on"])))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = set()
    for r in pii.personal_data(df).collect():
        known = {(s, e) for s, _, e in pii.base_spans(rows[r.doc_id][1])}
        got |= {(r.doc_id, *map(int, x.split(":")[1:])) for x in r.spans.split(",") if x and tuple(map(int, x.split(":")[1:])) not in known}
    assert len(got & want) >= 0.95 * len(want), sorted(want - got)[:5]
    assert len(got & want) >= 0.95 * len(got), sorted(got - want)[:5]
    likely = pii.fit(df)
    of = lambda t: likely[next(iter(pii.candidates(t, pii.base_spans(t))))[3]]
    assert min(of("at bob@mail.example.org"), of("at 4242424242424242"), of("at 4.77.81.92")) > 0.5 > max(of("version 4.0"), of("order 9807915762804490"))


def test_packing(spark, docs, none):
    from geoagg import _tokenizer_assets
    from tokenizers import Tokenizer

    path = str(_tokenizer_assets.path("byte_bpe_50k.json"))
    coder = Tokenizer.from_file(path)
    rows, df = docs
    extra = [(900, "a\u00a0 b\n\n c 's \u2003x <|endoftext|>", "", 0, "", 0), (None, "null id", "", 0, "", 0)]
    df = df.union(spark.createDataFrame(extra, SCHEMA))
    got = packing.pack_documents(df, path, 64, pool=16, added=True).collect()
    want = collections.Counter()
    for k, t, *_ in [*rows, *extra]:
        ids = [*coder.encode(t or "", add_special_tokens=False).ids, packing.END]
        n = -(-len(ids) // 64)
        cuts = [0, *(len(ids) - 64 * (n - j) for j in range(1, n)), len(ids)]
        for j in range(n):
            piece = ids[cuts[j] : cuts[j + 1]]
            want[k, j, cuts[j], len(piece), zlib.crc32(np.array(piece, "<u4").tobytes())] += 1
    assert collections.Counter(tuple(r)[:5] for r in got) == want
    bins = collections.defaultdict(list)
    for r in got:
        bins[r.sequence_id].append((r.offset, r.length))
    for members in bins.values():
        at = 0
        for offset, length in sorted(members):
            assert offset == at
            at += length
        assert at <= 64
    least = -(-sum(r.length for r in got) // 64)
    assert len(bins) <= least * 1.1 + 1
    assert found(packing.pack_documents(none, path)) == []


def test_packing_query_has_the_ids_of_the_unmodified_tokenizer(spark, tmp_path):
    from geoagg import _tokenizer_assets
    from tokenizers import Tokenizer

    path = str(_tokenizer_assets.path("byte_bpe_50k.json"))
    coder, mark = Tokenizer.from_file(path), "<|endoftext|>"
    texts = [f"a {mark} b", mark, mark + mark, f"x{mark}y", f"  {mark}\n\n {mark}  z", f"a\u00a0 b {mark}\u2003 c's{mark}'s", "<|endof", "text|> tail", f"<|{mark}|>", "plain words", None, "", f"ends in {packing.BETWEEN[:2]}", f"{packing.BETWEEN[1:]} starts", f"has {packing.BETWEEN} it", "\ufdd0"]
    spark.createDataFrame([(k, t) for k, t in enumerate(texts)], "doc_id long, text string").coalesce(1).write.parquet(f"{tmp_path}/documents.parquet")
    encoded = [[*coder.encode(t or "", add_special_tokens=False).ids, packing.END] for t in texts]
    assert encoded[0] == [64, 220, 50256, 275, packing.END]
    want = [(k, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())) for k, ids in enumerate(encoded)]
    same(registry.QUERIES["op10_best_fit_packing"](spark, str(tmp_path)).select("doc_id", "length", "ids_crc32"), want)
    pipeline = pytest.importorskip("corpus_pipeline")
    packed = pipeline.pack(spark, spark.read.parquet(f"{tmp_path}/documents.parquet"), "")
    same(packed.select("doc_id", "length", "ids_crc32"), want)


def triplets(bins, capacity, seed):
    """Pieces of which each bin takes exactly three; best fit decreasing can not find them."""
    rng, out = random.Random(seed), []
    for _ in range(bins):
        x = rng.randint(capacity * 38 // 100, capacity * 49 // 100)
        y = rng.randint((capacity - x) // 2 - capacity // 20, (capacity - x) // 2)
        out += [x, y, capacity - x - y]
    return out


def test_islands_beat_their_best_fit_seed_and_share_their_elites(spark):
    capacity = 1000
    rows, seeds = [], {}
    for pool in range(3):
        size = triplets(30, capacity, pool)
        seeds[pool] = len(packing.best_fit([], list(range(len(size))), size, capacity))
        rows += [(pool, pool * 1000 + k, x) for k, x in enumerate(size)]
    dealt = spark.createDataFrame(rows, "pool long, uid long, length long")
    # fmt: off
    most = {n: packing.evolved(dealt, capacity, packing.Scratch(spark, "islands"), "x", islands=4, epochs=n).mapInArrow(packing._placed(capacity, True), "uid long, length long, sequence_id long, offset long").collect() for n in (1, 6)}
    # fmt: on
    count = {n: [len({r.sequence_id for r in found_ if r.uid // 1000 == pool}) for pool in range(3)] for n, found_ in most.items()}
    assert all(n <= seeds[pool] for pool, n in enumerate(count[1]))
    assert sum(count[6]) < sum(seeds.values()) and sum(count[6]) <= sum(count[1])
    assert sorted(r.uid for r in most[6]) == sorted(u for _, u, _ in rows)
    bins = collections.defaultdict(int)
    for r in most[6]:
        bins[r.sequence_id] += r.length
    assert max(bins.values()) <= capacity


@pytest.mark.parametrize("name", sorted(registry.ORACLES))
def test_registered_sql(spark, sf, name):
    con = duckdb.connect()
    for t in ("documents", "pages", "benchmark"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df = registry.QUERIES[name](spark, sf)
    want = con.sql(registry.ORACLES[name])
    order = sorted(range(len(want.columns)), key=lambda k: want.columns[k])
    rows = sorted(repr(tuple(r[k] for k in order)) for r in want.fetchall())
    assert sorted(repr(tuple(r[c] for c in sorted(df.columns))) for r in df.collect()) == rows


def test_pipeline(spark, sf):
    pipeline = pytest.importorskip("corpus_pipeline")
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for name, stage in pipeline.STAGES[:-1]:
        out = stage(spark, docs, sf)
        assert out.columns == docs.columns, name
    out = pipeline.run(spark, sf).collect()
    kept = {r.doc_id for r in out}
    assert kept and kept <= {r.doc_id for r in docs.select("doc_id").collect()}


def test_pipeline_on_empty_tables_and_clashing_columns(spark, tmp_path):
    pipeline = pytest.importorskip("corpus_pipeline")
    schema = "doc_id long, text string, lang string, source string, n_chars long, `row` string, id int, score string, `group` string, component_id string, kept int"
    rows = [(1, "a few plain words stand here", "en", "s", 5, "r", 1, "x", "g", "c", 0), (None, None, None, None, None, None, None, None, None, None, None), (2, "a few  plain words stand here", "en", "s", 5, "r", 1, "x", "g", "c", 0)]
    spark.createDataFrame([], "doc_id long, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    for name, own, left in (("full", rows, 2), ("none", [], 0)):
        docs = spark.createDataFrame(own, schema).coalesce(1)
        docs.write.parquet(f"{tmp_path}/{name}")
        docs = spark.read.parquet(f"{tmp_path}/{name}")
        for _, stage in pipeline.STAGES[:-1]:
            out = stage(spark, docs, str(tmp_path))
            assert out.columns == docs.columns
            docs = spark.createDataFrame(out.collect(), schema)
        assert docs.count() == left
        assert pipeline.pack(spark, docs, str(tmp_path)).count() == left


def test_pipeline_decides_by_row(spark, tmp_path):
    """Null and repeated ids, by brute force over rows told apart by source."""
    pipeline = pytest.importorskip("corpus_pipeline")
    rng = random.Random(11)
    say = lambda n: " ".join(rng.choice(WORDS) + str(rng.randrange(60)) for _ in range(n))
    item, near, clean = say(14), say(200), [say(40) for _ in range(6)]
    texts = [(None, clean[0]), (None, clean[1]), (None, clean[0]), (5, clean[2]), (5, clean[2]), (5, clean[3]), (6, f"{clean[4]} {item}"), (6, clean[4])]
    texts += [(7, near), (7, near), (8, near + " extra"), (None, near + " other"), (9, "nasty " + clean[5]), (9, clean[5]), (10, None), (10, ""), (None, None)]
    rows = [(k, t, "en", str(n), len(t or "")) for n, (k, t) in enumerate(texts)]
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    train = [(100 + k, (rng.choice(["nasty ", "awful "]) if k % 4 == 0 else "") + say(12), "en", "train", 0) for k in range(800)]
    spark.createDataFrame([(r[0], int(r[1].startswith(("nasty", "awful")))) for r in train], "doc_id long, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([(1, item)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    spark.createDataFrame(rows + train, schema).repartition(3).write.parquet(f"{tmp_path}/documents.parquet")
    left = lambda df: sorted(int(r.source) for r in df.where("source <> 'train'").collect())

    def first(numbers, group, order):
        best = {}
        for n in numbers:
            g = group(n)
            best[g] = min(best.get(g, n), n, key=order)
        return best.values()

    def shingles(t):
        w = (t or "").split()
        return {tuple(w[k : k + 5]) for k in range(len(w) - 4)}

    alike = lambda a, b: a == b or (shingles(a) and 100 * len(shingles(a) & shingles(b)) >= 80 * len(shingles(a) | shingles(b)))
    known = lambda n: -1 if rows[n][0] is None else rows[n][0]
    text = lambda n: rows[n][1]
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    every = range(len(rows))
    assert left(pipeline.toxicity(spark, docs, str(tmp_path))) == [n for n in every if "nasty" not in (text(n) or "")]
    assert left(pipeline.decontaminate(spark, docs, str(tmp_path))) == [n for n in every if item not in (text(n) or "")]
    # Which of equal rows with one id stays is open, so what stays is compared by id and text.
    facts = lambda numbers: sorted((known(n), text(n) or "") for n in numbers)
    copies = list(first(every, lambda n: "".join((text(n) or "").split()), lambda n: (-len(text(n) or ""), known(n))))
    assert facts(left(pipeline.exact_dedup(spark, docs, str(tmp_path)))) == facts(copies)
    components = list(first(every, lambda n: next(m for m in every if alike(text(m), text(n))) if shingles(text(n)) else ("alone", n), known))
    assert facts(left(pipeline.near_dedup(spark, docs, str(tmp_path)))) == facts(components)
    # Also of rows that come from no file.
    loose = spark.createDataFrame(rows, schema).repartition(3)
    assert facts(left(pipeline.exact_dedup(spark, loose, str(tmp_path)))) == facts(copies)
    out = pipeline.run(spark, str(tmp_path)).where("doc_id is null or doc_id < 100").collect()
    survivors = [0, 1, 3, 5, 7, 11, 13, 16]
    assert collections.Counter(r.doc_id for r in out) == collections.Counter(rows[n][0] for n in survivors)
