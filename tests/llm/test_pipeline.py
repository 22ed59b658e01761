"""The pipeline's stages on odd tables, and each stage's rows against plain versions."""

import random

import corpus_pipeline
import pytest
from pyspark.sql import functions as F
from test_operators import ODD, components, shingles

from motif_engine.llm import mixing, neardup, pieces, secrets, toxicity

COLUMNS = "doc_id long, text string, lang string, source string, n_chars long, t_id int, d_id string, m_size int, x_id int, secret_spans string, key int"


@pytest.fixture(scope="module")
def home(spark, tmp_path_factory):
    """A folder of two tables: odd documents, with columns named like those inside, and labels with nulls and ties."""
    at = tmp_path_factory.mktemp("odd")
    r = random.Random(11)
    vocab = [f"word{i}" for i in range(200)]
    base = [r.choice(vocab) for _ in range(60)]
    near = [*base[:30], "other", *base[30:]]
    long = " ".join(r.choice(vocab) for _ in range(200_000))
    texts = ODD + [" ".join(base), " ".join(near), " ".join(base), long, long + " end", "key: password=hunter22 " + "0123456789abcdef" * 2, "you idiot moron scum", "a kind sentence"]
    rows = [(i, t, "en" if i % 3 else None, f"s{i % 2}" if i % 4 else None, len(t or ""), i, "d", 7, None, "s", 1) for i, t in enumerate(texts)]
    rows += [(None, "no id here but words enough", None, None, None, None, None, None, None, None, None), (None, None, None, None, None, None, None, None, None, None, None), (3, "one", "en", "s1", 3, 3, "d", 7, None, "s", 1)]
    spark.createDataFrame(rows, COLUMNS).write.parquet(f"{at}/documents.parquet")
    labels = [(len(texts) - 2, 0, 1), (len(texts) - 1, 1, 0), (len(texts) - 1, 1, 0), (3, None, None), (None, 1, 0), (4, 1, 0), (5, 1, 7)]
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{at}/labels.parquet")
    return str(at)


def same(a, b):
    return sorted(map(repr, a)) == sorted(map(repr, b))


def test_odd_rows_pass_every_stage(spark, home):
    docs = spark.read.parquet(f"{home}/documents.parquet")
    rows = docs.collect()
    model = toxicity.train(docs, spark.read.parquet(f"{home}/labels.parquet"))
    weights = toxicity.Weights(model.table)
    clean = corpus_pipeline.drop_toxic(spark, docs, home).collect()
    assert same(clean, [x for x in rows if model.score(x.text, weights) < 0.5])

    one = corpus_pipeline.drop_copies(spark, docs, home)
    assert one.columns == docs.columns
    kept = one.collect()
    with_id = sorted({(x.doc_id, x.text) for x in rows if x.doc_id is not None}, key=lambda x: x[0])
    label = components([t for _, t in with_id], 80)
    want = sorted([with_id[i][0] for i, c in enumerate(label) if c == i], key=int)
    assert sorted(x.doc_id for x in kept if x.doc_id is not None) == want
    assert [x.text for x in sorted((x for x in kept if x.doc_id is None), key=str)].count(None) == 1
    assert all(x in rows for x in kept)

    masked = corpus_pipeline.mask_secrets(spark, docs, home)
    assert masked.columns == docs.columns and masked.count() == len(rows)
    assert masked.filter(F.regexp_like("text", F.lit("hunter22|[0-9a-f]{24,}"))).count() == 0
    assert masked.filter(F.col("text").isNotNull() & (F.col("n_chars") != F.length("text"))).count() == 0
    assert masked.filter("text IS NULL").count() == 2

    mixed = corpus_pipeline.mix_sources(spark, docs, home).collect()
    plan = mixing.plan_copies(docs, carry=True).collect()
    assert same(mixed, [x.m_row for x in plan for _ in range(x.m_copies)]) and all(x in rows for x in mixed)

    encoded = corpus_pipeline.to_pieces(spark, docs, home)
    assert encoded.columns == ["doc_id", "n_tokens", "token_ids", "round_trip"]
    assert encoded.count() == len(rows) and encoded.filter("NOT round_trip").count() == 0


def test_the_whole_run_on_odd_rows_equals_its_stages(spark, home):
    import sentencepiece

    docs = spark.read.parquet(f"{home}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        docs = spark.createDataFrame(stage(spark, docs, home).collect(), docs.schema)
    library = sentencepiece.SentencePieceProcessor(model_file=pieces.default_model())
    want = [(x.doc_id, library.encode(x.text or "")) for x in docs.collect()]
    got = [(x.doc_id, list(x.token_ids or [])) for x in corpus_pipeline.run(spark, home).collect()]
    assert same(got, want)


def test_empty_tables(spark, home, tmp_path):
    for name in ("documents", "labels"):
        spark.read.parquet(f"{home}/{name}.parquet").limit(0).write.parquet(f"{tmp_path}/{name}.parquet")
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, str(tmp_path))
        assert out.count() == 0 and (name == "pieces" or out.columns == docs.columns), name
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0


def test_documents_without_words_and_single_rows(spark, home):
    docs = spark.read.parquet(f"{home}/documents.parquet").filter("text IS NULL OR trim(text) = ''")
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, home)
        assert out.count() == (0 if name == "mixing" else docs.count()), name
    assert secrets.redact(docs, secrets.train(docs)).count() == docs.count()
    assert neardup.keep_one(docs.limit(1)).count() == 1 and shingles("") == set()
