"""The pipeline's stages against what the operators decide, on whole small tables."""

from collections import Counter

import corpus_pipeline as cp
from rowbridge.llm import mixing, partenum, quality

SF = "/root/testdata/sf0.001"


def test_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    assert [n for n, _ in cp.STAGES] == ["quality_rules", "toxicity", "near_duplicates", "mixing", "bpe"]
    kept = cp.quality_stage(spark, docs, SF)
    assert kept.columns == docs.columns
    rule = {r.doc_id for r in docs.collect() if quality.measured(r.text)[-1]}
    assert {r.doc_id for r in kept.collect()} == rule
    clean = cp.toxicity_stage(spark, kept, SF)
    assert clean.columns == docs.columns
    toxic = {r.doc_id for r in spark.read.parquet(f"{SF}/labels.parquet").filter("toxic = 1").collect()}
    left = {r.doc_id for r in clean.collect()}
    assert left <= rule and len(rule - left - toxic) <= 0.1 * len(rule)
    once = cp.duplicates_stage(spark, clean, SF)
    groups = partenum.near_duplicates(spark, clean).collect()
    assert {r.doc_id for r in once.collect()} == {r.component_id for r in groups}
    mixed = cp.mixing_stage(spark, once, SF)
    assert mixed.columns == docs.columns
    expected = Counter()
    for r in mixing.mix(spark, once).collect():
        n = r.whole + (r.part > 0 and 2 * r.part >= r["size"])
        if n and r["size"]:
            expected[r.doc_id] = n
    assert Counter(r.doc_id for r in mixed.collect()) == expected
    out = cp.encoding_stage(spark, mixed, SF)
    assert Counter(r.doc_id for r in out.collect()) == expected


def test_only_doubtful_texts_are_exchanged(spark, monkeypatch):
    """Documents that stay and have their ids for themselves are not compared with others for that."""
    text = lambda i: " ".join(f"w{i}x{j}" for j in range(30))
    rows = [(i, text(i)) for i in range(300)] + [(400, text(7)), (None, text(8)), (401, text(9) + " more"), (12, text(12)), (13, text(500)), (13, text(13)), (402, None), (403, "")]
    docs = spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    came, plain = [], type(docs).dropDuplicates

    def counting(df, subset=None):
        if subset == ["doc_id", "text"]:
            came.append(df.count())
        return plain(df, subset)

    monkeypatch.setattr(type(docs), "dropDuplicates", counting)
    got = Counter((r.doc_id, r.text) for r in cp.duplicates_stage(spark, docs, SF).collect())
    assert got == Counter([(i, text(i)) for i in range(300)] + [(13, text(500)), (402, None), (403, "")])
    assert came and came[0] <= 10


def test_run(spark):
    assert cp.run(spark, SF).count() > 0
