import importlib.util

import pytest

from skewgraph.llm import common, neardup
from .support import brute_components, brute_hits, brute_kept

if importlib.util.find_spec("corpus_pipeline") is None:
    pytest.skip("corpus_pipeline.py is absent", allow_module_level=True)


def test_stages_against_brute_force(spark, sf_dir):
    import corpus_pipeline as P

    docs = common.documents(spark, sf_dir)
    columns = docs.columns
    held = {r.doc_id: r.text for r in docs.collect()}
    truth = {r.doc_id: r.lang for r in docs.collect()}
    out = docs
    for name, stage in P.STAGES[:-1]:
        out = common.stored(stage(spark, out, sf_dir), name)
        assert out.columns == columns
        got = {r.doc_id: r.text for r in out.collect()}
        assert out.count() == len(got)
        if name == "language_id":
            assert len(got) >= 0.97 * sum(1 for x in truth.values() if x)
        elif name == "near_duplicates":
            want = brute_components(list(held.items()), neardup.SHINGLE, neardup.PERCENT)
            assert got == {i: held[i] for i, (_, c) in want.items() if c == i}
        elif name == "repeated_passages":
            assert got == {i: t for i, t in brute_kept(held).items() if t is not None}
        else:
            items = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect()]
            hits = brute_hits(list(held.items()), items)
            assert set(got) == {i for i, h in hits.items() if h[1] <= P.MOST_COVERED * h[0]}
            assert all(got[i] == held[i] for i in got if not hits[i][1])
            assert not any(h[1] for i, h in brute_hits([(i, got[i]) for i in got if hits[i][1]], items).items() if h[1] > 10)
        held = got
    packed = P.STAGES[-1][1](spark, out, sf_dir).collect()
    assert {r.doc_id for r in packed} == set(held)


def test_run_and_odd_inputs(spark, sf_dir, odd_docs, no_docs):
    import corpus_pipeline as P

    assert P.run(spark, sf_dir).count() > 0
    for table in (odd_docs, no_docs):
        out = table
        for name, stage in P.STAGES[:-1]:
            out = common.stored(stage(spark, out, sf_dir), name)
            assert out.columns == table.columns
        P.STAGES[-1][1](spark, out, sf_dir).count()


def test_the_driver_gets_no_row_for_each_term(spark, sf_dir, monkeypatch):
    """The counts of a fit reach the driver as columns; only rows for each language are collected."""
    from skewgraph.llm import language

    docs = common.documents(spark, sf_dir).limit(60)
    rows, kind = [], type(docs)
    collect = kind.collect
    monkeypatch.setattr(kind, "collect", lambda self: rows.append(len(got := collect(self))) or got)
    model = language.fit(docs)
    assert len(model.words) > 20 and max(rows) <= len(model.languages)


def test_near_duplicate_stage_writes_few_files(spark, monkeypatch):
    """Few documents are few tasks for the driver to keep, however many shuffle partitions there are."""
    import corpus_pipeline as P

    docs = spark.createDataFrame([(i, " ".join(f"w{(i // 2) * 50 + k}" for k in range(20))) for i in range(30)] + [(4, "once more")], "doc_id long, text string")
    files, stored = {}, common.stored

    def counted(df, name, *a, **b):
        out = stored(df, name, *a, **b)
        files[name] = len(out.inputFiles())
        return out

    settings = {"spark.sql.shuffle.partitions": "40", "spark.sql.adaptive.coalescePartitions.enabled": "false"}
    before = {k: spark.conf.get(k) for k in settings}
    monkeypatch.setattr(common, "stored", counted)
    try:
        for k, v in settings.items():
            spark.conf.set(k, v)
        left = sorted(r.doc_id for r in P.drop_near_duplicates(spark, docs, "").collect())
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)
    assert left == list(range(0, 30, 2))
    assert {k: files[k] for k in ("neardup", "gone", "repeated", "components")} == dict.fromkeys(("neardup", "gone", "repeated", "components"), 1)
