"""The text operators against plain versions, and their edge cases."""

import random
import re

import duckdb
import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from motif_engine.llm import ann, chat, langid, media, mixing, neardup, pieces, pii, toxicity
from motif_engine.llm.shingles import sets_of

ODD = [None, "", "   ", "one", "A b", "same words here in this row", "same words here in this row", "x" * 5000, "ÀÉ ñ 日本 語", "tab\tand\nline\x0bfeed here now"]


@pytest.fixture(scope="module")
def odd(spark):
    rows = [(i, t, "en" if i % 2 else None, f"s{i % 3}" if i % 4 else None, i) for i, t in enumerate(ODD)] + [(None, "text without id", "en", "s1", 0), (3, "one", "en", "s0", 3)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, m_size long")


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m.group().lower(), text or ""))


def shingles(text):
    w = words(text)
    return set() if not w else {tuple(w)} if len(w) < 5 else {tuple(w[i : i + 5]) for i in range(len(w) - 4)}


def test_shingle_sets_equal_plain_sets():
    r = random.Random(4)
    texts = ODD + ["".join(r.choice("aB c\né") for _ in range(r.randint(0, 60))) for _ in range(500)]
    sizes, marks = [], []
    for _, hashes, ends in sets_of(pa.array(texts)):
        sizes += np.diff(ends, prepend=0).tolist()
        marks += neardup.fingerprints(hashes, ends)
    assert sizes == [len(shingles(t)) for t in texts]
    plain = [frozenset(shingles(t)) for t in texts]
    for i in range(0, len(texts), 7):
        for j in range(len(texts)):
            assert (marks[i] == marks[j]) == (plain[i] == plain[j])


def test_signatures_estimate_similarity_and_follow_elements_only():
    r = np.random.default_rng(1)
    base = r.integers(0, 2**63, 400).astype(np.uint64)
    a, b = np.sort(base[:300]), np.sort(base[100:])
    sig = neardup.signatures(np.concatenate([a, b, a, a[:3]]), np.array([300, 600, 900, 903]), 250)
    assert (sig[0] == sig[2]).all()
    assert abs((sig[0] == sig[1]).mean() - 0.5) < 0.12
    single = neardup.signatures(a[:3], np.array([3]), 250)
    assert (single[0] == sig[3]).all() and (sig < 2**60).all()


def components(texts, percent=85):
    sets = [shingles(t) for t in texts]
    label = list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if sets[i] and sets[j] and 100 * both >= percent * (len(sets[i]) + len(sets[j]) - both) and label[i] != label[j]:
                old, new = max(label[i], label[j]), min(label[i], label[j])
                label = [new if x == old else x for x in label]
    return label


def test_neardup_equals_brute_force_on_chains_of_edits(spark):
    r = random.Random(7)
    vocab = [f"w{i}" for i in range(300)]
    texts = []
    for _ in range(5):
        base = [r.choice(vocab) for _ in range(120)]
        for _ in range(14):
            texts.append(" ".join(base))
            base = list(base)
            for _ in range(r.randint(0, 3)):
                base[r.randrange(len(base))] = r.choice(vocab)
    texts += ODD
    got = {r_.d_id: (r_.component_id, r_.d_n) for r_ in neardup.group(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    want = components(texts)
    assert [got[i][0] for i in range(len(texts))] == want
    assert [got[i][1] for i in range(len(texts))] == [len(shingles(t)) for t in texts]


def test_neardup_odd_rows(spark, odd):
    rows = neardup.group(odd).collect()
    assert len(rows) == odd.count()
    assert neardup.group(odd.limit(0)).count() == 0
    kept = neardup.keep_one(odd)
    assert kept.columns == odd.columns
    assert sorted(r.text for r in kept.filter("trim(text) <> ''").collect()) == sorted({t for t in ODD if t and t.strip()} | {"text without id"})


def test_mixing_meets_targets(spark, odd, mid):
    docs = spark.read.parquet(f"{mid}/documents.parquet")
    rows = mixing.plan_copies(docs).collect()
    by = {}
    for r in rows:
        s = by.setdefault(r.m_source, [0, r.m_target, 0, r.m_source_size])
        s[0] += r.m_copies * r.m_size
        s[2] = max(s[2], r.m_size)
        assert 0 <= r.m_copies <= 2
    assert abs(sum(t for _, t, _, _ in by.values()) - 1.5 * sum(s for *_, s in by.values())) < 1e-3
    for taken, target, longest, size in by.values():
        assert abs(taken - target) <= 2 * longest and target <= 2 * size + 1e-6
    small = mixing.plan_copies(odd).collect()
    assert len(small) == odd.count()
    assert sorted(map(tuple, small), key=str) == sorted(map(tuple, mixing.plan_copies(odd).collect()), key=str)
    assert mixing.mix(odd).columns == odd.columns and mixing.plan_copies(odd.limit(0)).count() == 0
    assert "Python" not in mixing.mix(odd)._jdf.queryExecution().toString()


def test_chat_collapse(spark):
    rows = [(1, 0, "user", "hi"), (1, 1, "bot", "yo"), (2, 0, "user", "hi"), (3, 0, "user", "hi"), (3, 1, "bot", "yo"), (3, 2, "user", None), (4, 0, "user", "hi"), (4, 1, "bot", "no"), (5, 0, "user", "hi"), (5, 1, "bot", "no"), (None, 0, "user", "alone")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("c_conv", F.lit(1))
    got = {r.conv_id: r.rendered for r in chat.render(chat.collapse(df)).collect()}
    assert set(got) == {3, 4, None}
    assert got[4] == "<|user|>\nhi<|end|>\n<|bot|>\nno<|end|>\n"
    long = spark.range(3000).select(F.lit(9).alias("conv_id"), F.col("id").alias("turn"), F.lit("user").alias("role"), F.col("id").cast("string").alias("text"))
    cut_ = long.filter("turn < 2500").withColumn("conv_id", F.lit(8))
    parts = chat.render(chat.collapse(long.unionByName(cut_))).collect()
    assert sorted((r.conv_id, r.part, r.n_turns) for r in parts) == [(9, 0, 1024), (9, 1, 1024), (9, 2, 952)]
    assert chat.render(chat.collapse(df.limit(0))).count() == 0


def test_pieces_equal_the_library(spark, odd, mid):
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=pieces.default_model())
    model = pieces.PieceModel.load(pieces.default_model())
    r = random.Random(3)
    vocab = [p.replace("▁", " ") for p in model.ids]
    texts = ["".join(r.choice(vocab) for _ in range(r.randint(1, 9))) for _ in range(2000)] + [t for t in ODD if t] + ["  a  b\n\n c", "日本 😀", "\r\n\x00", "a▁ b"]
    assert pieces.Encoder(model)(texts) == sp.encode(texts, num_threads=1)
    docs = spark.read.parquet(f"{mid}/documents.parquet").select("doc_id", "text")
    enc = pieces.encode(docs, model)
    assert enc.filter("NOT round_trip").count() == 0
    back = pieces.decode(enc, model).withColumnRenamed("text", "again").join(docs, F.col("x_id") == F.col("doc_id"))
    assert back.filter(~F.col("again").eqNullSafe(F.col("text"))).count() == 0
    assert pieces.encode(odd, model).count() == odd.count()


def test_pii_base_and_field(spark, odd, mid):
    def brute(t):
        o = [("email", m.start(), m.end()) for m in pii.EMAIL.finditer(t)]
        o += [("ip", m.start(), m.end()) for m in pii.IP.finditer(t) if all(int(x) <= 255 for x in m.group().split("."))]
        digits = lambda m: re.sub("[^0-9]", "", m.group())
        o += [("card", m.start(), m.end()) for m in pii.CARD.finditer(t) if 14 <= len(digits(m)) <= 19 and pii.luhn(digits(m))]
        o += [("phone", m.start(), m.end()) for m in pii.PHONE.finditer(t) if 10 <= len(digits(m)) <= 15]
        return sorted(o, key=lambda s: (s[1], pii.KINDS.index(s[0])))

    r = random.Random(1)
    for alphabet, n in (("a1@.+- (é0b%", 24), ("1234567890  -.+", 40)):
        for _ in range(4000):
            t = "".join(r.choice(alphabet) for _ in range(r.randint(0, n)))
            assert brute(t) == pii.base_spans(t), t
    docs = spark.read.parquet(f"{mid}/documents.parquet")
    model = pii.train(docs)
    texts = {x.doc_id: x.text for x in docs.collect()}
    for x in pii.scan(docs, model).collect():
        assert set(filter(None, pii.line(brute(texts[x.doc_id])).split(","))) <= set(x.spans.split(","))
    (base, added), = pii.spans_of(["card 4532015112830366 and 4929348385146306 and again 4532015112830366 4929348385146306"], model)
    assert len(base) == 2 and [a[0] for a in added] == ["card"]
    assert pii.spans_of(["nothing 12 to 2.0 see, 1999"], model)[0] == ([], [])
    assert pii.scan(odd, model).count() == odd.count() and pii.redact(odd, model).columns == odd.columns


def test_language_and_toxicity_on_held_out_rows(spark, odd):
    d = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    net = langid.train(docs, per_language=300)
    got = langid.predict(docs, net).join(docs, F.col("x_id") == F.col("doc_id")).filter(langid.bucket_of(F.col("doc_id"), 4) == 2)
    assert got.agg(F.avg((F.col("lang_pred") == F.col("lang")).cast("int"))).first()[0] > 0.98
    out = {(r.x_id, r.lang_pred) for r in langid.predict(odd, net).collect()}
    assert {(0, "und"), (1, "und"), (2, "und")} <= out
    assert langid.train(docs.limit(0)) is None and langid.predict(odd, None).filter("lang_pred <> 'und'").count() == 0
    model = toxicity.train(docs, labels)
    held = toxicity.score(docs, model).join(labels, F.col("x_id") == F.col("doc_id")).filter(toxicity.bucket_of(F.col("doc_id"), 5) == 0)
    c = {(r.toxic, r.hit): r.n for r in held.groupBy("toxic", (F.col("score") >= 0.5).alias("hit")).agg(F.count(F.lit(1)).alias("n")).collect()}
    assert c[1, True] / (c[1, True] + c.get((1, False), 0)) > 0.85
    assert c.get((0, True), 0) / (c[0, False] + c.get((0, True), 0)) < 0.01
    assert toxicity.score(odd, model).count() == odd.count() and toxicity.keep_clean(odd, model).columns == odd.columns
    assert toxicity.sentences(spark.createDataFrame([(1, "Nice day. You idiot moron scum.")], "doc_id long, text string"), model).count() >= 1
    assert toxicity.train(docs.limit(0), labels).bias < -5


def test_neighbours(spark, mid):
    v = spark.read.parquet(f"{mid}/embeddings.parquet")
    rows = ann.search(v, block=200).collect()
    x = {r.vec_id: np.array(r.embedding, float) for r in v.collect()}
    hit = 0
    for q in (i for i in x if i % 50 == 0):
        best = sorted((i for i in x if i != q), key=lambda i: (-float(ann.cosine(x[q], x[i][None])[0]), i))[:5]
        hit += len(set(best) & {r.vec_id for r in rows if r.query_id == q})
    assert hit / len(rows) >= 0.9
    odd = spark.createDataFrame([(0, [1.0, 0.0]), (50, None), (100, [0.0, 0.0]), (1, [1.0, 0.0]), (2, [2.0, 0.0]), (3, [float("nan"), 1.0]), (4, [0.0, 1.0])], "vec_id long, embedding array<double>")
    got = [(r.query_id, r["rank"], r.vec_id) for r in ann.search(odd).orderBy("rank").collect()]
    assert got == [(0, 1, 1), (0, 2, 2), (0, 3, 4)]
    assert ann.search(odd.limit(0)).count() == 0


def test_images(spark, mid):
    vectors = spark.read.parquet(f"{mid}/embeddings.parquet").limit(60)
    images = media.render(vectors)
    extra = spark.createDataFrame([(100001, None), (100002, b""), (100003, b"junk")], "image_id long, image binary")
    first = images.orderBy("image_id").limit(1)
    again = first.withColumn("image_id", F.lit(100004).cast("long"))
    got = {r.x_id: r.component_id for r in media.copies(images.unionByName(extra).unionByName(again)).collect()}
    assert all(got[i] == got[i + 1] == i for i in got if i % 2 == 0 and i < 100000)
    assert got[100004] == first.first().image_id and [got[i] for i in (100001, 100002, 100003)] == [100001, 100002, 100003]
    assert media.copies(images.limit(0)).count() == 0
    assert media.decode(media.encode_pgm(np.full((4, 5), 7.0))).shape == (4, 5)


def test_sql_of_the_queries(spark, small):
    from motif_engine.llm.queries import QUERIES
    from motif_engine.llm.sql import SQL

    con = duckdb.connect()
    for t in ("documents", "embeddings", "conversations"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{small}/{t}.parquet')")
    for name, sql in SQL.items():
        cur = con.execute(sql)
        cols = [c[0] for c in cur.description]
        want = sorted(map(repr, cur.fetchall()))
        assert sorted(repr(tuple(r[c] for c in cols)) for r in QUERIES[name](spark, small).collect()) == want, name


def test_pipeline_stages(spark, small):
    import corpus_pipeline

    docs = spark.read.parquet(f"{small}/documents.parquet")
    clean = corpus_pipeline.drop_toxic(spark, docs, small)
    one = corpus_pipeline.drop_copies(spark, clean, small)
    masked = corpus_pipeline.mask_secrets(spark, one, small)
    assert clean.columns == one.columns == masked.columns == docs.columns
    assert one.count() == masked.count() <= clean.count() <= docs.count()
    assert masked.filter(F.regexp_like("text", F.lit("[0-9a-f]{24,}"))).count() == 0
    assert corpus_pipeline.run(spark, small).columns == ["doc_id", "n_tokens", "token_ids", "round_trip"]
