import random

import pyarrow as pa
import pytest

import corpus_pipeline
from dualmix.llm import neardup, packing, quality, secrets
from dualmix.llm.tokens import encoder, tokenizer_path
from tests.llm.test_detection import brute_classes, brute_hits, said, vocabulary

COLUMNS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    at = tmp_path_factory.mktemp("corpus")
    rng, words = random.Random(8), vocabulary()
    item = said(rng, words, 14)
    docs, labels = [], []
    for k in range(300):
        good = k % 5 != 0
        t = said(rng, words, rng.randint(20, 60)).capitalize() + "."
        docs.append((k, t if good else t.upper().replace(" ", "!! "), "en", f"s{k % 3}", len(t)))
        labels.append((k, int(good), 0))
    docs += [(300 + k, docs[1][1] if k < 5 else docs[2][1] + " more", "en", "s", 9) for k in range(8)]
    docs += [(310, f"Before {item} after.", "en", None, 3), (311, 'Good prose, though token = "04dbebab91ab85687d33eeaaf9ac699e1188f962" is here.', None, "s", 4), (312, None, None, None, None), (313, "", "en", "s", 0)]
    spark.createDataFrame(docs, COLUMNS).repartition(3).write.parquet(str(at / "documents.parquet"))
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").coalesce(1).write.parquet(str(at / "labels.parquet"))
    spark.createDataFrame([(1, item), (2, None)], "item_id long, text string").coalesce(1).write.parquet(str(at / "benchmark.parquet"))
    return str(at), docs, [(1, item), (2, None)]


def test_pipeline_by_brute_force(spark, folder):
    at, docs, items = folder
    model = quality.train(spark.read.parquet(f"{at}/documents.parquet"), spark.read.parquet(f"{at}/labels.parquet"))
    kept = [d for d in docs if model.score(quality.features(pa.array([d[1]], pa.string())))[0] >= 0.3]
    first = brute_classes([d[1] for d in kept])
    kept = [d for i, d in enumerate(kept) if first[i] == i]
    clean = [d for d, h in zip(kept, brute_hits([d[1] for d in kept], items)) if not h[4]]
    want = {d[0]: len(encoder(tokenizer_path("byte_bpe_50k.json")).tok.encode(secrets.mask(d[1]) or "").ids) + 1 for d in clean}
    got = corpus_pipeline.run(spark, at).toPandas()
    assert got.groupby("doc_id").length.sum().to_dict() == want
    assert {0, 5, 300, 306, 310} & set(want) == set() and {1, 2, 311} <= set(want)
    assert got.groupby("sequence_id").length.sum().max() <= packing.CAPACITY


def test_stages_keep_columns_and_odd_rows(spark, folder):
    at, docs, _ = folder
    odd = spark.createDataFrame([(*d, 1, "x") for d in docs[-6:]] + [(None, None, None, None, None, None, None)] * 2, COLUMNS + ", score int, _gone string")
    for df in (odd, odd.limit(0)):
        for name, stage in corpus_pipeline.STAGES[:-1]:
            out = stage(spark, df, at)
            assert out.columns == df.columns, name
            assert out.count() <= df.count()
        assert corpus_pipeline.STAGES[-1][1](spark, df, at).count() == (df.count() if df is odd else 0)
    masked = corpus_pipeline.secret_scans(spark, odd, at).where("doc_id = 311").first()
    assert masked.text == 'Good prose, though token = "[SECRET]" is here.' and masked.n_chars == len(masked.text)


def test_stage_order():
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_classifier", "minhash_near_dedup", "benchmark_decontamination", "secret_scans", "best_fit_packing"]
    assert corpus_pipeline.ORACLE_SQL is None and neardup.THRESHOLD == 0.8
