import hashlib
import itertools
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from skewgraph.llm import chat, common, decontaminate, fingerprint, language, quality, sharding
from skewgraph.llm import queries as Q


# -- language --------------------------------------------------------------


def test_language_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.01"
    truth = {r.doc_id: r.lang for r in common.documents(spark, sf).collect()}
    rows = Q.op2_language_id(spark, sf).collect()
    assert len(rows) == len(truth)
    for r in rows:
        assert r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) and 0 <= r.score <= 1
    held = [r for r in rows if r.held_out and truth[r.doc_id]]
    assert np.mean([r.lang_pred == truth[r.doc_id] for r in held]) > 0.97


def test_language_of_odd_texts(spark, odd_docs, no_docs):
    model = language.fit(odd_docs)
    got = {r.doc_id: (r.lang_pred, r.score) for r in language.identify(odd_docs, model).collect()}
    assert got[3] == got[4] == got[5] == got[6] == ("und", 0.0) and got[7][0] == "fr" and got[1][0] == "en"
    none = language.fit(no_docs)
    assert {r.lang_pred for r in language.identify(odd_docs, none).collect()} == {"und"} and language.identify(no_docs, model).count() == 0


def test_unseen_words_back_off_to_ngrams():
    words = {("a", "hello"): 5, ("b", "monde"): 5}
    grams = {}
    for (lang, w), n in words.items():
        for k in range(1, 6):
            for g in language.grams(w, k):
                grams[lang, g] = grams.get((lang, g), 0) + n
    m = language.LanguageModel(["a", "b"], words, grams)
    assert m.predict("Hellos")[0] == "a" and m.predict("mondes")[0] == "b" and m.predict("hello monde")[1] == pytest.approx(0.5)


def plain_tables(words, grams, languages):
    """Of words and of each length of n-grams: counts, terms, and what a language's smoothed counts add up to."""
    for table in (words, *({k: n for k, n in grams.items() if len(k[1]) == level} for level in range(1, 6))):
        terms = {t for _, t in table}
        yield table, terms, {x: sum(table.get((x, t), 0) + 0.5 for t in terms) + 1 for x in languages}


def test_every_score_against_a_plain_loop(spark):
    """Words first, then the longest n-grams of which any is known, for every occurrence."""
    rows = [(r.doc_id, r.text, r.lang) for r in common.documents(spark, "/root/testdata/sf0.001").collect()]
    held = [r for r in rows if r[0] % 3 == 0][:40]
    learnt = spark.createDataFrame([r for r in rows if r[0] % 3], "doc_id long, text string, lang string")
    model = language.fit(learnt)
    words, grams = {}, {}
    for _, text, lang in (r for r in rows if r[0] % 3 and r[1] is not None and r[2] is not None):
        for w in language.words_of(text.lower()):
            words[lang, w] = words.get((lang, w), 0) + 1
    for (lang, w), n in words.items():
        for k in range(1, 6):
            for g in language.grams(w, k):
                grams[lang, g] = grams.get((lang, g), 0) + n
    languages = sorted({lang for lang, _ in words})

    def often(table):
        total = {}
        for (_, t), n in table.items():
            total[t] = total.get(t, 0) + n
        return {k: n for k, n in table.items() if total[k[1]] >= language.MIN_COUNT}

    (words, vocabulary, whole), *levels = plain_tables(often(words), often(grams), languages)
    for doc_id, text, _ in held:
        if text is None:
            continue
        sums, n_words = dict.fromkeys(languages, 0.0), 0
        for w in language.words_of(text.lower()):
            n_words += 1
            for x in languages:
                if w in vocabulary:
                    sums[x] += np.log((words.get((x, w), 0) + 0.5) / whole[x])
                    continue
                for level in range(5, 0, -1):
                    table, terms, total = levels[level - 1]
                    known = [g for g in language.grams(w, level) if g in terms]
                    if known:
                        sums[x] += np.mean([np.log((table.get((x, g), 0) + 0.5) / total[x]) for g in known])
                        break
        lang, score = model.predict(text)
        if not n_words:
            assert (lang, score) == ("und", 0.0)
            continue
        scaled = np.array([sums[x] for x in languages]) * min(1.0, language.EVIDENCE / n_words)
        share = np.exp(scaled - scaled.max())
        assert lang == languages[int(share.argmax())] and score == pytest.approx(1 / share.sum(), abs=2e-3)


def spelt(n):
    return "big" + "".join("abcdefghij"[int(c)] for c in f"{n:04d}")


def test_small_languages_keep_their_words(spark):
    """A language with few and rare words stands beside one with many; none is left out."""
    rows = [(i, " ".join(spelt((i * 40 + k) % 3000) for k in range(40)), "aa") for i in range(600)] + [(1000 + i, f"klein{'abcde'[i % 5]} wort{'fgh'[i % 3]}", f"l{i // 6:03d}") for i in range(420)]
    model = language.fit(spark.createDataFrame(rows, "doc_id long, text string, lang string"))
    assert len(model.languages) == 71 and {"kleina", "worth", spelt(7)} <= set(model.words)


# -- sharding --------------------------------------------------------------


def test_shards_by_rows(spark, sf_dir, odd_docs, no_docs):
    rows = Q.op4_two_pass_shuffle(spark, sf_dir).collect()
    docs = {r.doc_id: r.text for r in common.documents(spark, sf_dir).collect()}
    counts = {}
    for r in rows:
        raw = docs[r.doc_id].encode()
        assert (r.size, r.text_crc32, r.law) == (len(raw) + 8, zlib.crc32(raw), "rows")
        counts.setdefault(r.shard, []).append(r.slot)
    assert sorted(counts) == list(range(24)) and all(sorted(v) == list(range(len(v))) for v in counts.values())
    n = [len(v) for v in counts.values()]
    assert max(n) - min(n) <= 1 and len(rows) == len(docs)
    again = {(r.doc_id, r.shard, r.slot) for r in Q.op4_two_pass_shuffle(spark, sf_dir).collect()}
    assert again == {(r.doc_id, r.shard, r.slot) for r in rows}
    for bucket in (100, 10**9):
        out = sharding.shards(odd_docs, 5, bucket_bytes=bucket).collect()
        assert len(out) == odd_docs.count() and sorted((r.shard, r.slot) for r in out) == [(k, s) for k in range(5) for s in range(3 if k < len(out) % 5 else 2)]
    assert sharding.shards(no_docs, 5).count() == 0


def test_rows_equal_but_for_other_columns(spark, monkeypatch):
    """The order follows from the rows, not from how they arrive; many equal rows don't share a bucket."""
    rows = [(None, None, k % 50, {"m": k % 3}) for k in range(150)] + [(1, "a", 0, None)] * 40
    df = spark.createDataFrame(rows, "doc_id long, text string, other long, tags map<string,int>")
    for hot in (10**6, 20):
        monkeypatch.setattr(sharding, "HOT_COPIES", hot)
        runs = [sorted((r.shard, r.slot, r.doc_id or -1, r.other, str(r.tags)) for r in sharding.shards(d, 7, bucket_bytes=64).collect()) for d in (df.repartition(5), df.orderBy("other").coalesce(1))]
        assert runs[0] == runs[1] and len(runs[0]) == 190
        assert sorted((x[2], x[3], x[4]) for x in runs[0]) == sorted((i or -1, o, str(t)) for i, _, o, t in rows)
    mixed, n = sharding.shuffle_rows(df, bucket_bytes=64)
    assert n > 8 and mixed.where("doc_id = 1").select("_bucket").distinct().count() > 3


def test_fisher_yates_is_uniform():
    seen = {}
    for seed in range(6000):
        k = tuple(sharding.fisher_yates(3, seed))
        seen[k] = seen.get(k, 0) + 1
    assert len(seen) == 6 and max(seen.values()) < 1.15 * min(seen.values())


# -- chat ------------------------------------------------------------------


def least_cost(roles):
    """Exhaustive search over all choices of all turns."""
    best = [None]

    def go(i, state, cost):
        if best[0] is not None and cost >= best[0]:
            return
        if i == len(roles):
            total = cost + chat.END[state]
            best[0] = total if best[0] is None else min(best[0], total)
            return
        for fixed, _, takes, to, _ in chat.CHOICES[state]:
            go(i + 1, to, cost + fixed + (0 if takes == roles[i] else chat.RELABEL))

    go(0, chat.START, 0)
    return best[0]


def replay(turns, roles):
    state, cost = chat.START, 0
    for (filler, role, merged), given in zip(turns, roles):
        step = next(c for c in chat.CHOICES[state] if (c[1], c[2], c[4]) == (filler, role, merged))
        cost += step[0] + (0 if role == given else chat.RELABEL)
        state = step[3]
    return cost + chat.END[state]


def test_repairs_are_the_cheapest(spark, monkeypatch):
    monkeypatch.setattr(chat, "RUN", 2)  # conversations cross runs
    names = [*chat.ROLES, "tool"]
    rows, want = [], {}
    for k, roles in enumerate(r for n in (1, 2, 3, 4) for r in itertools.product(range(4), repeat=n)):
        want[k] = least_cost([r if r < 3 else -1 for r in roles])
        rows += [(k, t, names[r], f"t{t}") for t, r in enumerate(roles)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {}
    for r in chat.repair(df).collect():
        got.setdefault(r.conv_id, []).append(r)
    for k, v in got.items():
        v.sort(key=lambda r: r.turn)
        turns = [(chat.ROLES.index(r.inserted) if r.inserted else -1, chat.ROLES.index(r.role_out), r.merged) for r in v]
        assert v[0].conversation_cost == want[k] == replay(turns, [chat.role_code(r.role_in) for r in v])
        text = "".join(r.rendered for r in v)
        assert re.fullmatch(r"(<\|system\|>\n[^<]*<\|end\|>\n)?(<\|user\|>\n[^<]*<\|end\|>\n<\|assistant\|>\n[^<]*<\|end\|>\n)+", text)
        assert all(f"t{r.turn}" in text for r in v)
    assert len(got) == len(want)


def test_one_turn_number_in_many_runs(spark, monkeypatch):
    """Equal and null turn numbers are cut into runs like any; places count on, and costs are those of the whole."""
    monkeypatch.setattr(chat, "RUN", 3)
    names = ["assistant", "system", "tool", "user"]
    rows = [(1, None, names[k % 4], f"t{k:02d}") for k in range(14)] + [(1, 5, names[k % 3], "same") for k in range(20)] + [(1, 6, "user", "u")] + [(2, 7, "user", "x")] * 9
    got = {}
    for r in chat.repair(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").repartition(3)).collect():
        got.setdefault((r.conv_id, r.turn), []).append(r)
    for (conv, turn), v in got.items():
        assert sorted(r.place for r in v) == list(range(sum(x[:2] == (conv, turn) for x in rows)))
    for conv in (1, 2):
        v = sorted((r for k, x in got.items() if k[0] == conv for r in x), key=lambda r: (r.turn is not None, r.turn or 0, r.place))
        roles = [chat.role_code(r.role_in) for r in v]
        turns = [(chat.ROLES.index(r.inserted) if r.inserted else -1, chat.ROLES.index(r.role_out), r.merged) for r in v]
        assert [r.role_in for r in v] == [x[2] for x in sorted((x for x in rows if x[0] == conv), key=lambda x: (x[1] is not None, x[1] or 0, x[2], x[3]))]
        whole = chat.run_costs(roles)[chat.START] + np.array([chat.END[s] for s in range(4)])
        assert {r.conversation_cost for r in v} == {int(whole.min())} == {replay(turns, roles)}
        assert re.fullmatch(r"(<\|system\|>\n[^<]*<\|end\|>\n)?(<\|user\|>\n[^<]*<\|end\|>\n<\|assistant\|>\n[^<]*<\|end\|>\n)+", "".join(r.rendered for r in v))


def test_odd_conversations(spark):
    kind = "conv_id long, turn long, role string, text string"
    df = spark.createDataFrame([(1, None, None, None), (1, 0, "USER ", "a"), (1, 0, "user", "a"), (1, 0, "user", "a"), (None, 3, "assistant", "b")], kind)
    rows = chat.repair(df).collect()
    assert len(rows) == 5 and sorted(r.place for r in rows if r.conv_id == 1) == [0, 0, 1, 2]
    assert chat.repair(df.limit(0)).count() == 0


# -- decontamination ---------------------------------------------------------

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def words(text):
    return WORD.findall(re.sub(r"[A-Z]", lambda m: m[0].lower(), text or ""))


def brute_hits(docs, items, window=10):
    seen = {}
    for i, t in items:
        w = words(t)
        for k in range(max(1, len(w) - window + 1) if w else 0):
            seen.setdefault(tuple(w[k : k + window]), set()).add(str(i))
    lengths = {len(k) for k in seen}
    out = {}
    for i, t in docs:
        w, found = words(t), set()
        hit = [False] * len(w)
        for n in lengths:
            for k in range(len(w) - n + 1):
                if (x := seen.get(tuple(w[k : k + n]))) is not None:
                    found |= x
                    hit[k : k + n] = [True] * n
        out[i] = (len(w), sum(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest(), any(hit))
    return out


def test_decontamination_against_brute_force(spark, sf_dir):
    docs = [(r.doc_id, r.text) for r in common.documents(spark, sf_dir).collect()]
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect()]
    got = {r.doc_id: (r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated) for r in Q.op7_decontamination(spark, sf_dir).collect()}
    assert got == brute_hits(docs, items) and any(x[4] for x in got.values())


@pytest.mark.parametrize("seed", range(4))
def test_automaton_on_a_small_alphabet(spark, seed):
    r = np.random.default_rng(seed)
    items = [(k, " ".join(r.choice(list("abc"), r.integers(1, 25)))) for k in range(25)] + [(100, None), (101, "..."), (102, "a b"), (103, "a b")]
    docs = [(k, " ".join(r.choice(list("abcx"), r.integers(0, 120)))) for k in range(40)] + [(98, "A,b."), (99, None)]
    d, i = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    for block in (10**6, 60):  # one automaton, and several
        rows = decontaminate.find_hits(d, i, block_words=block).collect()
        assert {x.doc_id: (x.n_words, x.n_hit, len(x["items"]), hashlib.sha256(",".join(x["items"]).encode()).hexdigest(), x.n_hit > 0) for x in rows} == brute_hits(docs, items)
        for x in rows:
            left = words(x.kept_text if x.n_hit else x.text)
            gone = {p for a, b in x.spans for p in range(a, b + 1)}
            assert left == [w for p, w in enumerate(words(x.text)) if p not in gone]


def test_odd_documents_and_no_items(spark, odd_docs, no_docs):
    items = spark.createDataFrame([(1, "the cat sat on the mat and then it ran away")], "item_id long, text string")
    rows = decontaminate.find_hits(odd_docs, items).collect()
    assert len(rows) == odd_docs.count() and {r.doc_id for r in rows if r.n_hit} == {1, 2}
    assert {r.n_hit for r in decontaminate.find_hits(odd_docs, items.limit(0)).collect()} == {0}
    assert decontaminate.find_hits(no_docs, items).count() == 0
    two = items.unionByName(spark.createDataFrame([(2, "which nobody asked for but which has to stay")], "item_id long, text string"))
    several = decontaminate.find_hits(odd_docs, two, window=5, block_words=10).collect()  # a block for each item; equal and null identifiers
    assert sorted((r.doc_id or 0, r.n_hit, tuple(r["items"])) for r in several) == sorted((r.doc_id or 0, r.n_hit, tuple(r["items"])) for r in decontaminate.find_hits(odd_docs, two, window=5).collect())
    assert len(several) == odd_docs.count() and sorted(r.doc_id or 0 for r in several if r.n_hit) == [0, 1, 2, 2]


# -- fingerprints --------------------------------------------------------------


def jaccard(a, b):
    a, b = fingerprint.terms_of(a), fingerprint.terms_of(b)
    return sum((a & b).values()) / max(1, sum((a | b).values()))


def test_fingerprints(spark, sf_dir):
    docs = sorted((r.doc_id, r.text) for r in common.documents(spark, sf_dir).collect())
    rows = {r.doc_id: r for r in Q.op8_weighted_fingerprints(spark, sf_dir).collect()}
    errors, by_text = [], {}
    for k, (i, t) in enumerate(docs):
        n = docs[(k + 1) % len(docs)][1]
        q = len(t) // 4
        e = t[: len(t) - q] + n[:q]
        r = rows[i]
        assert r.n_chars == len(t) and r.edited_sha256 == hashlib.sha256(e.encode()).hexdigest()
        assert by_text.setdefault(t, r.fingerprint) == r.fingerprint
        assert r.near_next == fingerprint.likeness(bytes.fromhex(r.fingerprint), bytes.fromhex(rows[docs[(k + 1) % len(docs)][0]].fingerprint))
        errors += [r.near_edited - jaccard(t, e), r.near_next - jaccard(t, n)]
    assert abs(np.mean(errors)) < 0.01 and np.std(errors) < 0.07 and len(rows) == len(docs)


def test_fingerprints_of_odd_texts(odd_docs, no_docs):
    rows = fingerprint.compare_with_next(odd_docs).collect()
    assert len(rows) == odd_docs.count() and fingerprint.compare_with_next(no_docs).count() == 0
    empty = [r.fingerprint for r in rows if r.doc_id in (3, 4, 5)]
    assert len(set(empty)) == 1 and [r.near_edited for r in rows if r.doc_id == 4] == [1.0]
    assert fingerprint.compare_with_next(odd_docs.where("doc_id = 8")).first().near_next == 1.0
    assert fingerprint.fingerprint_column(odd_docs, name="fp").select("fp").distinct().count() < odd_docs.count()


def test_texts_of_more_terms_than_are_held(monkeypatch):
    """Chunks of a text's terms give the samples that all terms at once give."""
    texts = [" ".join(f"t{k * i % 977}" for k in range(700)) for i in (1, 2, 3)]
    whole = fingerprint.fingerprints(texts)
    monkeypatch.setattr(fingerprint, "HELD_TERMS", 50)
    assert fingerprint.fingerprints(texts) == whole


def test_samples_against_the_definition():
    """Each sample is the term and step of the least ln c - r (t - b + 1), computed term by term."""
    counted = fingerprint.terms_of("a a a b c c d e e e e e f " * 3 + "g h i")
    names = list(counted)
    hashes = np.array([fingerprint.xxhash.xxh3_64_intdigest(n) for n in names], dtype=np.uint64)
    draws = fingerprint.Draws(hashes)
    want = []
    for k in range(fingerprint.SAMPLES):
        found = []
        for i, n in enumerate(names):
            r, b, lnc = float(draws.r[i, k]), float(draws.b[i, k]), float(draws.lnc[i, k])
            t = np.floor(np.float32(np.log(counted[n])) / np.float32(r) + np.float32(b))
            found.append((lnc - r * (t - b + 1), i, int(t)))
        _, i, t = min(found)
        with np.errstate(over="ignore"):
            x = fingerprint.mix64(hashes[i : i + 1] + np.uint64(t) * np.uint64(0xD6E8FEB86659FD93) if t >= 0 else hashes[i : i + 1] - np.uint64(-t) * np.uint64(0xD6E8FEB86659FD93))
            want.append(int(fingerprint.mix64(x + fingerprint._K[k])[0]) & 0xFFFF)
    got = np.frombuffer(fingerprint.fingerprints([" ".join(x for n in names for x in [n.decode()] * counted[n])])[0], dtype="<u2").tolist()
    assert sum(a == b for a, b in zip(got, want)) >= fingerprint.SAMPLES - 1  # 32-bit rounding may part a tie


def test_weights_count():
    a, b = "x " * 8 + "y", "x " * 4 + "y z"
    many = [(fingerprint.fingerprints([a.replace("x", f"x{k}").replace("y", f"y{k}"), b.replace("x", f"x{k}").replace("y", f"y{k}").replace("z", f"z{k}")])) for k in range(60)]
    assert abs(np.mean([fingerprint.likeness(p, q) for p, q in many]) - 0.5) < 0.04


# -- quality -----------------------------------------------------------------


def test_quality_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.01"
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    rows = Q.op10_line_quality(spark, sf).join(labels, "doc_id").where("held_out").collect()
    assert all(zlib.crc32(str(r.doc_id).encode()) % 4 == 2 for r in rows)
    assert np.mean([r.predicted == r.quality for r in rows]) > 0.95
    assert all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.7) for r in rows)


def test_planted_bad_lines_are_found(spark):
    """Lines of bad documents inside good ones get lower chances than the lines around them."""
    sf = "/root/testdata/sf0.01"
    labels = spark.read.parquet(f"{sf}/labels.parquet").where("quality is not null")
    docs = common.documents(spark, sf).join(labels.select("doc_id", "quality"), "doc_id")
    field = quality.fit(docs.where("doc_id % 4 <> 2"))
    held = docs.where("doc_id % 4 = 2 and text is not null").collect()
    bad = [x for r in held if not r.quality for x in r.text.split("\n")]
    rng, rows, truth = np.random.default_rng(0), [], {}
    for r in held:
        own = r.text.split("\n")
        if r.quality and len(own) > 3:
            k, j = rng.integers(1, len(own)), rng.integers(0, len(bad) - 3)
            rows.append((r.doc_id, "\n".join(own[:k] + bad[j : j + 3] + own[k:])))
            truth.update({(r.doc_id, i): k <= i < k + 3 for i in range(len(own) + 3)})
    got = {(r.doc_id, r.line): r.chance for r in quality.label_lines(spark.createDataFrame(rows, "doc_id long, text string"), field).collect()}
    planted, own = (np.array([got[k] for k, x in truth.items() if x == y]) for y in (True, False))
    assert set(got) == set(truth) and (own[:, None] > planted[None, :]).mean() > 0.85 and (own >= 0.5).mean() > 0.95
    assert abs(field.move).max() < 0.5  # no chain that never switches


def test_marginals_against_enumeration():
    r = np.random.default_rng(0)
    counts = np.array([1, 3, 4])
    emit, move = r.normal(size=(8, 2)), r.normal(size=(2, 2))
    chance, moves, log_z = quality.marginals(emit, counts, move)
    at, want_moves = 0, np.zeros((2, 2))
    for d, n in enumerate(counts):
        total, per, pairs = 0.0, np.zeros((n, 2)), np.zeros((2, 2))
        for y in itertools.product((0, 1), repeat=int(n)):
            w = np.exp(sum(emit[at + i, y[i]] for i in range(n)) + sum(move[a, b] for a, b in zip(y, y[1:])))
            total += w
            for i in range(n):
                per[i, y[i]] += w
            for a, b in zip(y, y[1:]):
                pairs[a, b] += w
        assert np.allclose(chance[at : at + n], per / total) and np.isclose(log_z[d], np.log(total))
        want_moves += pairs / total
        at += n
    assert np.allclose(moves, want_moves)


def test_quality_of_odd_texts(spark, odd_docs, no_docs):
    labelled = odd_docs.where("doc_id is not null").withColumn("quality", (F.col("doc_id") % 2).cast("int"))
    field = quality.fit(labelled)
    rows = quality.score(odd_docs, field).collect()
    assert len(rows) == odd_docs.count() and all(0 <= r.score <= 1 for r in rows)
    assert quality.score(no_docs, field).count() == 0
    none = quality.fit(labelled.limit(0))
    assert {r.score for r in quality.score(odd_docs, none).collect()} == {0.5}
