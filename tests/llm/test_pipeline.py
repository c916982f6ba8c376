"""The pipeline against plain Python, stage by stage, on the smallest tables."""

import collections
import re
import zlib

import pytest

pytest.importorskip("eventfacets.llm.queries")
corpus_pipeline = pytest.importorskip("corpus_pipeline")

WORD = re.compile("[^\x20\x09-\x0d]+")


def test_stages(spark, sf_dir):
    from tests.llm.test_text_operators import base_measures, library_ids, slow_components, slow_fingerprint

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    names, stages = docs.columns, dict(corpus_pipeline.STAGES)
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality rules", "near duplicates", "decontamination", "mixing", "token ids"]
    rows = {r.doc_id: r for r in docs.collect()}

    kept = stages["quality rules"](spark, docs, sf_dir)
    want = set()
    for i, r in rows.items():
        n, chars, symbols, dup, rep = base_measures(r.text)
        lines = [x for x in (r.text or "").split("\n") if WORD.search(x)]
        shouts = (r.text or "").count("!")
        if not (n < 10 or 100 * rep > 20 * n or 100 * symbols > 8 * chars or (dup >= 3 and 100 * dup > 30 * len(lines)) or 100 * shouts > 5 * chars):
            want.add(i)
    assert kept.columns == names and {r.doc_id for r in kept.collect()} == want and len(want) < len(rows)

    kept = stages["near duplicates"](spark, kept, sf_dir)
    fps = {i: slow_fingerprint(rows[i].text) for i in want}
    comp = slow_components(set(fps.values()))
    first = {}
    for i in sorted(want):
        first.setdefault(comp[fps[i]], i)
    assert kept.columns == names and sorted(r.doc_id for r in kept.collect()) == sorted(first.values())

    kept = stages["decontamination"](spark, kept, sf_dir)
    bare = lambda t: " " + " ".join(re.findall(r"\w+", (t or "").lower())) + " "
    items = [bare(r.text) for r in spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect()]
    clean = {i for i in first.values() if not any(x in bare(rows[i].text) for x in items)}
    assert kept.columns == names and {r.doc_id for r in kept.collect()} == clean

    mixed = stages["mixing"](spark, kept, sf_dir)
    times = collections.Counter(r.doc_id for r in mixed.collect())
    assert mixed.columns == names and set(times) <= clean and max(times.values()) <= 2
    size = {i: len(WORD.findall(rows[i].text or "")) for i in clean}
    assert sum(size[i] * n for i, n in times.items()) == pytest.approx(1.5 * sum(size.values()), rel=0.05)

    out = stages["token ids"](spark, mixed, sf_dir).collect()
    assert collections.Counter(r.doc_id for r in out) == times
    assert sum(r.n_tokens for r in out) == sum(n * (len(library_ids([rows[i].text])[0]) + 1) for i, n in times.items())
    some = sorted(times)[:40]
    ids = dict(zip(some, library_ids([rows[i].text for i in some])))
    crc = {i: zlib.crc32(b"".join(x.to_bytes(4, "little") for x in [*found, 2])) for i, found in ids.items()}
    at = 0
    for r in sorted(out, key=lambda r: r.start):
        assert r.start == at and crc.get(r.doc_id, r.ids_crc32) == r.ids_crc32
        at += r.n_tokens


def test_stages_take_odd_rows(spark, sf_dir):
    """Nulls in any column, empty and repeated rows, shared ids, and columns named like the stages' own."""
    good = " ".join(f"word{i} stands here" for i in range(30))
    rows = [(1, good, "a", 5), (1, good, "a", 5), (1, good + " more", None, None), (None, good.upper() + " other words", "b", 1), (None, None, None, None), (2, "", "b", 2), (3, " ".join(f"x{i}" for i in range(9000)), "b", 3)]
    schema = "doc_id long, text string, source string, size int"
    docs = spark.createDataFrame([(*r, "lead", 0.5, "row") for r in rows], schema + ", start string, score double, doc_row string").repartition(3)
    names = docs.columns
    stages = dict(corpus_pipeline.STAGES)
    kept = stages["quality rules"](spark, docs, sf_dir)
    assert kept.columns == names and kept.count() == 5
    once = stages["near duplicates"](spark, kept, sf_dir)
    assert once.columns == names and 2 <= once.count() <= 4 and once.count() == once.select("doc_id", "text").distinct().count()
    clean = stages["decontamination"](spark, once, sf_dir)
    mixed = stages["mixing"](spark, clean, sf_dir)
    assert clean.columns == mixed.columns == names
    out = stages["token ids"](spark, mixed, sf_dir)
    assert out.columns == ["doc_id", "start", "n_tokens", "ids_crc32"] and out.count() == mixed.count()
    empty = docs.limit(0)
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, sf_dir).count() == 0, name


def test_run_and_entry(spark, sf_dir):
    import __spark_entry__

    got = {tuple(r) for r in __spark_entry__.queries()["pipeline"](spark, sf_dir).collect()}
    assert got == {tuple(r) for r in corpus_pipeline.run(spark, sf_dir).collect()} and got
