import io
import zlib

import numpy as np
from skewgraph import _tokenizer_assets
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from skewgraph.llm import common, packing, sstable
from skewgraph.llm.tokens import encode_texts

BYTES, WORDS = _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("word_bpe_49k.json")
PLAIN = {}


def plain(path, texts):
    if path not in PLAIN:
        PLAIN[path] = Tokenizer.from_file(path)
    return [np.asarray(x.ids, dtype="<u2").tobytes() for x in PLAIN[path].encode_batch(list(texts), add_special_tokens=False)]


@pytest.mark.parametrize("path", [BYTES, WORDS])
@settings(max_examples=150, deadline=None)
@given(texts=st.lists(st.text(alphabet="abé \n\t.'1日́ \x1f\x01<|S", max_size=25), max_size=5))
def test_pieces_give_the_ids_of_whole_texts(path, texts):
    assert encode_texts(path, texts) == plain(path, texts)


@pytest.mark.parametrize("path", [BYTES, WORDS])
def test_whole_documents(spark, sf_dir, path):
    texts = [r.text for r in common.documents(spark, sf_dir).select("text").collect()]
    assert encode_texts(path, texts) == plain(path, texts)


def test_large_vocabularies_have_wide_ids(tmp_path, spark):
    import json

    held = json.load(open(WORDS))
    n = max(held["model"]["vocab"].values()) + 1
    for t in held["added_tokens"]:
        n = max(n, t["id"] + 1)
    held["added_tokens"].append(dict(held["added_tokens"][-1], id=70_000, content="<|far|>"))
    held["model"]["vocab"].update({f"\x02{i}": i for i in range(n, 70_001)})
    held["model"]["vocab"]["<|far|>"] = held["model"]["vocab"].pop("\x0270000")
    path = str(tmp_path / "large.json")
    json.dump(held, open(path, "w"))
    texts = ["a plain text", "with <|far|> in it", "", "two  blanks <|far|>"]
    want = [Tokenizer.from_file(path).encode(t, add_special_tokens=False).ids for t in texts]
    assert [np.frombuffer(x, dtype="<u4").tolist() for x in encode_texts(path, texts)] == want and max(want[1]) == 70_000
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    manifest = sstable.write_token_shards(docs, path, f"file://{tmp_path}/shards", end_id=9)
    got = {r.doc_id: np.frombuffer(r.ids, dtype="<u4").tolist() for r in sstable.read_token_shards(manifest).collect()}
    assert got == {i: [*ids, 9] for i, ids in enumerate(want)} and sstable.lookup(manifest, 1)[0].tolist() == got[1]
    assert {r.doc_id: r.doc_tokens for r in packing.cut_documents(docs, path).collect()} == {i: len(ids) + 1 for i, ids in enumerate(want)}


def test_shard_round_trip_and_lookup():
    out = io.BytesIO()
    w = sstable.ShardWriter(out, block_bytes=300)
    rows = [(None, b"nn")] + [(i, bytes([i % 7, 1] * (i % 5))) for i in range(-50, 200, 2)] + [(300, b"aa"), (300, b"bb")]
    for i, v in rows:
        w.add(sstable.key_of(i), v)
    w.close()
    r = sstable.ShardReader(io.BytesIO(out.getvalue()), len(out.getvalue()))
    assert [(sstable.id_of(k), v) for k, v in r] == rows and len(r.blocks) > 3
    for i, v in rows[:-2]:
        assert r.get(sstable.key_of(i)) == [v]
    assert r.get(sstable.key_of(300)) == [b"aa", b"bb"]
    misses = [i for i in range(-49, 200, 2) if r.may_hold(sstable.key_of(i))]
    assert all(r.get(sstable.key_of(i)) == [] for i in range(-49, 200, 2)) and len(misses) < 12
    with pytest.raises(ValueError):
        w.add(sstable.key_of(0), b"")
    broken = bytearray(out.getvalue())
    broken[20] ^= 1
    with pytest.raises(ValueError):
        list(sstable.ShardReader(io.BytesIO(bytes(broken)), len(broken)))


def test_token_shards(spark, odd_docs, no_docs):
    m = sstable.write_token_shards(odd_docs, BYTES, common.shared_dir(spark, "t"))
    got = sorted((r.start, r.doc_id, r.n_tokens, r.ids) for r in sstable.read_token_shards(m).collect())
    rows = sorted(((r.doc_id, r.text or "") for r in odd_docs.collect()), key=lambda x: (x[0] is not None, x[0] or 0))
    at = 0
    assert len(got) == len(rows)
    for (start, i, n, ids), (want_id, text) in zip(got, rows):
        want = np.append(np.frombuffer(plain(BYTES, [text])[0], dtype="<u2"), 0).astype("<u4")
        assert (start, i, n) == (at, want_id, len(want)) and zlib.crc32(ids) == zlib.crc32(want.tobytes())
        at += n
    assert [len(x) for x in sstable.lookup(m, 2)] == [19, 19] or len(sstable.lookup(m, 2)) == 2
    assert sstable.lookup(m, 77) == [] and len(sstable.lookup(m, None)) == 1
    assert sstable.read_token_shards(sstable.write_token_shards(no_docs, BYTES, common.shared_dir(spark, "t"))).count() == 0


@settings(max_examples=80, deadline=None)
@given(counts=st.dictionaries(st.integers(1, 32), st.integers(1, 200), max_size=20))
def test_patterns_hold_every_piece(counts):
    patterns = packing.shortest_pack_first(counts, 32)
    held = {}
    for pattern, n in patterns:
        assert sum(pattern) <= 32 and n > 0
        for x in pattern:
            held[x] = held.get(x, 0) + n
    assert held == counts and len(patterns) <= 4 * len(counts) + 1


def check_packed(rows, length=2048):
    seqs, docs = {}, {}
    for r in rows:
        seqs.setdefault(r.sequence_id, []).append((r.offset, r.length))
        docs.setdefault(r.doc_id, []).append((r.start, r.length, r.doc_tokens))
    for v in seqs.values():
        at = 0
        for offset, n in sorted(v):
            assert offset == at
            at += n
        assert at <= length
    assert sorted(seqs) == list(range(len(seqs)))
    return docs


def test_packing(spark, sf_dir, odd_docs, no_docs):
    docs = common.documents(spark, sf_dir)
    rows = packing.pack(packing.cut_documents(docs, WORDS)).collect()
    pieces = check_packed(rows)
    texts = {r.doc_id: r.text for r in docs.collect()}
    ids = {(r.doc_id, r.start): r.ids for r in rows}
    for i, parts in pieces.items():
        want = np.append(np.frombuffer(plain(WORDS, [texts[i]])[0], dtype="<u2"), 1).astype("<u4")
        assert b"".join(ids[i, s] for s, _, _ in sorted(parts)) == want.tobytes() and {d for _, _, d in parts} == {len(want)}
    odd = packing.pack(packing.cut_documents(odd_docs, WORDS))
    check_packed(odd.collect())
    assert odd.agg({"length": "sum"}).first()[0] == sum(len(x) // 2 + 1 for x in plain(WORDS, [r.text or "" for r in odd_docs.collect()]))
    assert packing.pack(packing.cut_documents(no_docs, WORDS)).count() == 0
    p = packing.padding(packing.pack(packing.cut_documents(docs, WORDS))).first()
    assert p.n_padding < 0.2 * p.n_ids
