import hashlib
import random
import re

import numpy as np

from skewgraph.llm import common, neardup, substring
from skewgraph.llm.queries import op3_minhash_near_dedup, op5_substring_dedup
from skewgraph.operators.components import connected_components, least_reachable

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def lower(text):
    return re.sub(r"[A-Z]", lambda m: m[0].lower(), text)


def shingles(text, width):
    w = WORD.findall(lower(text or ""))
    return {tuple(w)} if 0 < len(w) <= width else {tuple(w[i : i + width]) for i in range(len(w) - width + 1)}


def brute_components(docs, width, percent):
    sets = [(i, shingles(t, width)) for i, t in docs]
    parent = {i: i for i, _ in docs}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in range(len(sets)):
        for b in range(a):
            (i, s), (j, t) = sets[a], sets[b]
            if s and t and 100 * len(s & t) >= percent * len(s | t):
                x, y = root(i), root(j)
                parent[max(x, y)] = min(x, y)
    return {i: (len(s), root(i)) for i, s in sets}


def near(seed, base, share):
    r = random.Random(seed)
    w = base.split()
    for k in r.sample(range(len(w)), int(len(w) * share)):
        w[k] = f"neu{r.randrange(10**6)}"
    return " ".join(w)


def test_near_duplicates_against_brute_force(spark, sf_dir):
    docs = [(r.doc_id, r.text) for r in common.documents(spark, sf_dir).collect()][:120]
    base = " ".join(f"w{i * 7919 % 1000}" for i in range(200))
    docs += [(1000 + k, near(k, base, s)) for k, s in enumerate([0, 0, 0.01, 0.02, 0.03, 0.04, 0.05, 0.06, 0.08, 0.1] * 6)]
    df = spark.createDataFrame(docs, "doc_id long, text string")
    for width, percent in ((2, 80), (5, 80)):
        got = {r.doc_id: (r.n_shingles, r.component_id) for r in neardup.near_duplicates(df, width, percent).collect()}
        assert got == brute_components(docs, width, percent)


def test_query_is_the_same(spark, sf_dir):
    docs = [(r.doc_id, r.text) for r in common.documents(spark, sf_dir).collect()]
    want = brute_components(docs, 2, 80)
    assert {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in op3_minhash_near_dedup(spark, sf_dir).collect()} == {i: (n, c, c == i) for i, (n, c) in want.items()}


def test_one_identifier_with_different_texts(spark):
    """Rows of one identifier are one document, linked by either text."""
    one, two = (" ".join(f"{c}{i}" for i in range(40)) for c in "xy")
    rows = [(5, one), (5, two), (9, f"{one} z"), (7, f"{two} z"), (8, "other words"), (8, "other words"), (None, one), (None, one)]
    got = [(r.doc_id, r.n_shingles, r.component_id, r.kept) for r in neardup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), 2, 80).collect()]
    assert sorted(got, key=str) == sorted([(5, 39, 5, True), (5, 39, 5, True), (9, 40, 5, False), (7, 40, 5, False), (8, 1, 8, True), (8, 1, 8, True), (None, 39, None, True), (None, 39, None, True)], key=str)


def test_hot_leaders_and_small_blocks(spark, monkeypatch):
    """Salted joins and many blocks of a bucket find the links of one block."""
    monkeypatch.setattr(neardup, "HOT_PAIRS", 3)
    monkeypatch.setattr(neardup, "BLOCK", 7)
    test_large_open_buckets(spark)


def test_large_open_buckets(spark):
    """Two large families a little under the limit from each other: blocks are compared, and one bridge is found."""
    base = " ".join(f"v{i * 31 % 997}" for i in range(150))
    other = near(99, base, 0.062)
    docs = [(k, near(k, base, 0.02)) for k in range(40)] + [(100 + k, near(500 + k, other, 0.02)) for k in range(40)]
    df = spark.createDataFrame(docs, "doc_id long, text string")
    got = {r.doc_id: r.component_id for r in neardup.near_duplicates(df, 2, 80).collect()}
    assert got == {i: c for i, (_, c) in brute_components(docs, 2, 80).items()}


def test_joining_links_are_exact():
    r = np.random.default_rng(4)
    pool = r.integers(0, 2**63, 40).astype(np.uint64)
    sets = [np.unique(r.choice(pool, 25)) for _ in range(60)]
    comp = r.integers(0, 9, 60)
    for minor in (comp != 3, r.integers(0, 2, 60).astype(bool)):
        want = set()
        for i in range(60):
            for j in range(60):
                both = len(np.intersect1d(sets[i], sets[j]))
                if (minor[i] or minor[j]) and comp[i] < comp[j] and 100 * both >= 50 * (len(sets[i]) + len(sets[j]) - both):
                    want.add((comp[i], comp[j]))
        got = neardup.joining_links(np.arange(60), comp, sets, minor, 50)
        assert {(comp[a], comp[b]) for a, b in got} == want


def test_signatures_estimate_similarity():
    r = np.random.default_rng(1)
    errors = []
    for k in range(30):
        a = np.unique(r.integers(0, 2**63, 400).astype(np.uint64))
        b = np.unique(np.concatenate((a[: 300 + 3 * k], r.integers(0, 2**63, 60).astype(np.uint64))))
        j = len(np.intersect1d(a, b)) / len(np.union1d(a, b))
        errors.append((neardup.signature(a) == neardup.signature(b)).mean() - j)
    assert abs(np.mean(errors)) < 0.02 and np.std(errors) < 0.05


def test_odd_inputs(odd_docs, no_docs):
    rows = neardup.near_duplicates(odd_docs, 2, 80).collect()
    by = {}
    for r in rows:
        by.setdefault(r.doc_id, []).append((r.n_shingles, r.component_id, r.kept))
    assert len(rows) == odd_docs.count()
    assert by[2] == [(16, 1, False)] * 2 and by[3] == [(0, 3, True)] == by[3] and by[8] == [(1, 8, True)] and by[None][0][1:] == (None, True)
    assert neardup.near_duplicates(no_docs).count() == 0
    cut = substring.remove_repeats(odd_docs).collect()
    assert len(cut) == odd_docs.count() and substring.remove_repeats(no_docs).count() == 0
    assert sorted(r.n_removed for r in cut if r.doc_id == 2) == [17, 17] and [r.n_removed for r in cut if r.doc_id == 1] == [0]
    assert [(r.n_words, r.kept_text) for r in cut if r.doc_id == 3] == [(0, "")]


def brute_repeats(docs, width=13):
    first, out = {}, {}
    for i, text in sorted(docs):
        w = WORD.findall(text or "")
        gone = [False] * len(w)
        for k in range(len(w) - width + 1):
            if first.setdefault(tuple(w[k : k + width]), i) < i:
                gone[k : k + width] = [True] * width
        kept = " ".join(x for x, g in zip(w, gone) if not g)
        out[i] = (len(w), sum(gone), hashlib.sha256(kept.encode()).hexdigest())
    return out


def test_substring_dedup_against_brute_force(spark, sf_dir):
    docs = [(r.doc_id, r.text) for r in common.documents(spark, sf_dir).collect()]
    assert {r.doc_id: (r.n_words, r.n_removed, r.kept_sha256) for r in op5_substring_dedup(spark, sf_dir).collect()} == brute_repeats(docs)


def test_shared_passages_in_any_order(spark):
    r = random.Random(2)
    passage = " ".join(f"p{i}" for i in range(60))
    docs = []
    for i in range(150):
        own = [f"q{r.randrange(500)}" for _ in range(r.randrange(40))]
        cut = r.randrange(len(own) + 1)
        docs.append((i * 37 % 151, " ".join([*own[:cut], *([passage] if i % 3 else []), *own[cut:], *own[:cut]])))
    df = spark.createDataFrame(docs, "doc_id long, text string").repartition(5)
    got = {x.doc_id: (x.n_words, x.n_removed, hashlib.sha256(x.kept_text.encode()).hexdigest()) for x in substring.remove_repeats(df).collect()}
    assert got == brute_repeats(docs)


def test_sketch_never_loses_a_repeat(spark):
    words = [f"k{i}" for i in range(3000)]
    docs = spark.createDataFrame([(0, " ".join(words)), (1, " ".join(words[1000:2000]))], "doc_id long, text string")
    for n in (10, 100_000):
        cells, bitmap = substring.sketch(docs, n)
        h1, h2, _, _ = substring.windows([" ".join(words[1000:2000]).encode()])
        assert substring.kept_by(bitmap, cells, h1, h2).all()


def test_packed_entries_round_trip():
    r = np.random.default_rng(1)
    for _ in range(50):
        n = int(r.integers(1, 50))
        doc = np.sort(r.integers(0, 8, n))
        at = np.concatenate([np.sort(r.integers(0, int(r.choice([50, 10**6])), (doc == d).sum())) for d in np.unique(doc)])
        h1, h2 = r.integers(0, 2**63, n).astype(np.uint64), r.integers(0, 2**32, n).astype(np.uint32)
        key = doc * 77 - 5
        got = substring._unpack(substring._pack(h1, h2, doc, key, at))
        assert all((x == y).all() for x, y in zip(got, (h1, h2, doc, key, at)))
    x = np.sort(r.integers(0, 10**6, 500))
    assert (substring.unpack_ascending(substring.pack_ascending(x)) == x).all()


def test_removed_words_of_null_and_shared_identifiers(spark):
    p, a, b = (" ".join(f"{c}{i}" for i in range(20)) for c in "pab")
    rows = [(1, p), (None, f"{p} {a}"), (None, b), (None, f"{b} {p}"), (7, f"{a} {p}"), (7, b), (7, f"{a} {p}")]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    got = sorted((r.doc_id or 0, r.n_removed, r.kept_text) for r in substring.remove_repeats(df).collect())
    # rows without an identifier come after all: 1 has p, 7 has a and b
    assert got == sorted([(1, 0, p), (0, 40, ""), (0, 20, ""), (0, 40, ""), (7, 20, a), (7, 0, b), (7, 20, a)])


def test_small_tables_take_few_tasks(spark, monkeypatch):
    """However many shuffle partitions there are, few rows are written by few tasks and few links need no rounds, with the results of the rounds."""
    docs = [(k, near(k, " ".join(f"v{i * 31 % 997}" for i in range(80)), 0.02 * (k % 4))) for k in range(24)] + [(90, None), (91, "other")]
    df = spark.createDataFrame(docs, "doc_id long, text string")
    monkeypatch.setattr(neardup, "LOCAL_LINKS", 0)
    rounds = {r.doc_id: (r.n_shingles, r.component_id) for r in neardup.near_duplicates(df, 2, 80).collect()}
    monkeypatch.undo()
    files, stored = {}, common.stored

    def counted(df, name, *a, **b):
        out = stored(df, name, *a, **b)
        files.setdefault(name, []).append(len(out.inputFiles()))
        return out

    before = spark.conf.get("spark.sql.shuffle.partitions"), spark.conf.get("spark.sql.adaptive.coalescePartitions.enabled")
    spark.conf.set("spark.sql.shuffle.partitions", "40")
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    monkeypatch.setattr(common, "stored", counted)
    try:
        got = {r.doc_id: (r.n_shingles, r.component_id) for r in neardup.near_duplicates(df, 2, 80).collect()}
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before[0])
        spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", before[1])
    assert got == rounds == {i: x if x[0] else (0, i) for i, x in brute_components(docs, 2, 80).items()}
    assert {name: max(n) for name, n in files.items() if name in ("classes", "buckets", "pairs", "promising", "texts", "links", "components", "placed", "open")} == dict.fromkeys(files.keys() & {"classes", "buckets", "pairs", "promising", "texts", "links", "components", "placed", "open"}, 1)


def test_components_in_one_task(spark):
    r = np.random.default_rng(7)
    for n, m in ((40, 25), (300, 280), (1, 1)):
        edges = [(int(a) * 5 - 90, int(b) * 5 - 90) for a, b in r.integers(0, n, (m, 2))] + [(None, 3), (3, 3), (10**15, -4)]
        df = spark.createDataFrame(edges, "a long, b long").repartition(4)
        want = sorted(connected_components(df, "a", "b").collect())
        assert sorted(connected_components(df, "a", "b", local_edges=1000).collect()) == want
    path = np.arange(5000)
    ids, least = least_reachable(path[1:], path[:-1])
    assert (ids == path).all() and not least.any()
    assert connected_components(df.limit(0), "a", "b", local_edges=9).count() == 0
