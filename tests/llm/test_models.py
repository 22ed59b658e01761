"""The learned parts against plain computations: segmentations, forward pass, marginals, ratios, noisy-or; and odd inputs."""

import math
import random
from itertools import product

import numpy as np
import pytest
from pyspark.sql import functions as F

from motif_engine.llm import ann, langid, neardup, pieces, secrets, toxicity


def unigram(scores):
    names = [f"<0x{b:02X}>" for b in range(256)] + list(scores)
    return pieces.PieceModel.of(names, [0.0] * 256 + list(scores.values()), {p: 256 + i for i, p in enumerate(scores)}, list(range(256)), pieces.UNIGRAM)


def best_cut(model, word):
    """The largest sum over all segmentations, by trying every one."""
    floor = min(model.scores[i] for i in model.ids.values()) - pieces.PENALTY
    best = -math.inf
    for cuts in product((0, 1), repeat=len(word) - 1):
        parts, start = [], 0
        for i, c in enumerate((*cuts, 1), 1):
            if c:
                parts.append(word[start:i])
                start = i
        if all(p in model.ids or (len(p) == 1) for p in parts):
            best = max(best, sum(model.scores[model.ids[p]] if p in model.ids else floor for p in parts))
    return best


def test_unigram_encoding_is_the_best_segmentation():
    r = random.Random(5)
    scores = {c: -r.uniform(3, 6) for c in "ab▁"} | {"".join(r.choice("ab") for _ in range(r.randint(2, 5))): -r.uniform(2, 9) for _ in range(25)} | {"▁ab": -2.5, "▁ba": -4.0}
    model = unigram(scores)
    words = sorted({"▁" + "".join(r.choice("abc") for _ in range(r.randint(1, 8))) for _ in range(150)})
    floor = min(scores.values()) - pieces.PENALTY
    for word, ids in model.encode_words(words).items():
        assert model.surface(ids) == word.replace("▁", " ")
        total = sum(model.scores[i] if i >= 256 else floor for i in ids)
        assert math.isclose(total, best_cut(model, word), abs_tol=1e-9)
    assert model.encode_words(words) == {w: model.encode_words([w])[w] for w in words}


def test_unknown_kinds_are_refused(tmp_path):
    path = tmp_path / "m.model"
    path.write_bytes(bytes([0x12, 0x02, 0x18, 0x03]))  # a trainer message that names another kind
    with pytest.raises(ValueError):
        pieces.PieceModel.load(str(path))


def test_markov_ratio_equals_plain_python(spark, small):
    model = secrets.train(spark.read.parquet(f"{small}/documents.parquet"))
    k = len(secrets.ALPHABET)
    tokens = ["Z9x8Qw3Lm7Kp2Vt5Rb1N", "internationalization_configuration", "aaaaaaaaaaaaaaaaaaaaaaaa", "0123456789abcdef0123456789"]
    got = {r.t: r.s for r in spark.createDataFrame([(t,) for t in tokens], "t string").select("t", model.score(F.col("t")).alias("s")).collect()}
    for t in tokens:
        want = sum(model.ratios[secrets.ALPHABET.index(a) * k + secrets.ALPHABET.index(b)] for a, b in zip(t, t[1:], strict=False)) / (len(t) - 1)
        assert math.isclose(got[t], want, abs_tol=1e-9)


def test_token_around_a_base_span_is_masked_whole(spark, small):
    model = secrets.train(spark.read.parquet(f"{small}/documents.parquet"))
    df = spark.createDataFrame([(1, "key Q7xZ0123456789abcdef01234567Xq9Lw2 end")], "doc_id long, text string")
    assert secrets.redact(df, model).first().text == "key [SECRET] end"
    assert secrets.scan(df, model).first().n_hex == 1


def test_many_matches_in_a_long_text(spark, small):
    model = secrets.train(spark.read.parquet(f"{small}/documents.parquet"))
    text = "token=abcdef " * 3000 + "x" * 2_000_000
    row = secrets.scan(spark.createDataFrame([(1, text)], "doc_id long, text string"), model).first()
    assert row.n_assign == 3000 and row.spans.startswith("assign:0:12,assign:13:25")


def test_noisy_or_equals_the_product():
    model = toxicity.SentenceModel(-2.0, {"=bad": 3.0, "bad": 0.5})
    weights = toxicity.Weights(model.table)
    text = "Bad day. Good day! Badly bad"
    p = [toxicity.sigmoid(-2.0 + z) for z in (3.0, 0.0, 3.0 + 0.5)]
    assert math.isclose(model.score(text, weights), 1 - math.prod(1 - x for x in p), rel_tol=1e-9)
    assert model.score("", weights) == 0 and model.score(None, weights) == 0


def test_neighbours_of_each_length_and_across_cells(spark):
    r = np.random.default_rng(4)
    centre = r.normal(size=(6, 12))
    rows = [(i, (centre[i % 6] + r.normal(0, 0.15, 12)).tolist()) for i in range(900)] + [(1000 + i, r.normal(size=3).tolist()) for i in range(30)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumn("cell", F.lit(1)).withColumn("near", F.lit("x"))
    found = {}
    for x in ann.search(df, block=150).collect():
        found.setdefault(x.query_id, []).append((x["rank"], x.vec_id))
    hit = asked = 0
    for i, v in rows:
        if i % 50 == 0:
            others = [(float(ann.cosine(np.array(v), np.array(w)[None])[0]), -j, j) for j, w in rows if j != i and len(w) == len(v)]
            best = {j for *_, j in sorted(others, reverse=True)[:5]}
            hit, asked = hit + len(best & {j for _, j in found[i]}), asked + 5
    assert hit / asked >= 0.95


def test_forward_pass_of_the_byte_network(spark):
    """The table-driven prediction against the plain sums of the filters."""
    rows = [(i, ("the cat and the dog " if i % 2 else "der hund und die katze ") * 12, "en" if i % 2 else "de") for i in range(60)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string").withColumn("x_id", F.lit(0))
    net = langid.train(docs)
    got = {r.x_id: r.lang_pred for r in langid.predict(docs, net).collect()}
    assert all(got[i] == lang for i, _, lang in rows)
    empty = langid.predict(docs.limit(0), net)
    assert empty.count() == 0


def test_keep_one_with_repeats_clashes_and_long_texts(spark):
    long = " ".join(f"w{i}" for i in range(150_000))
    near = long.replace("w77 ", "other ")
    rows = [(1, long, 0), (2, near, 0), (3, "a b", 0), (3, "a b", 0), (3, "c d e f g h", 0), (None, "a b", 1), (4, None, 2), (4, None, 2), (5, "", 3), (6, "  ", 4)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, t_id int").withColumn("t_slot", F.lit(1)).withColumn("bits", F.lit(2)).withColumn("word", F.lit(3))
    out = neardup.keep_one(docs)
    assert out.columns == docs.columns
    got = sorted(((r.doc_id, (r.text or "")[:3]) for r in out.collect()), key=str)
    assert got == sorted([(1, "w0 "), (3, "a b"), (3, "c d"), (4, ""), (4, ""), (5, ""), (6, "  ")], key=str)
    assert neardup.keep_one(docs.limit(0)).count() == 0


def test_pieces_look_up_nothing_but_pieces():
    """F (op5_pieces): a word's parts that are no pieces cost nothing once their characters have been seen."""
    import pickle

    class Counting(dict):
        asked = 0

        def get(self, *args):
            Counting.asked += 1
            return super().get(*args)

        def __contains__(self, key):
            Counting.asked += 1
            return super().__contains__(key)

    model = pieces.PieceModel.load(pieces.default_model())
    words = [pieces.MARK + w for w in ("straßenbahn", "strassenbahnen", "información", "zzzqx", "\U0001f642x")]
    want = {w: model.encode_words([w])[w] for w in words}
    model.usable = Counting(model.usable)
    assert model.encode_words(words) == want and Counting.asked == 0
    model.usable = dict(model.usable)
    assert pickle.loads(pickle.dumps(model)).ends == {}
    assert [model.pieces[k] for _, k, _ in model.end_of("▁qstr")[0]] == [p for p in ("▁qstr", "qstr", "str", "tr", "r") if p in model.usable]
    encoder = pieces.Encoder(model)
    assert encoder(["a b  a\nb", None, " a", "b"]) == [[k for w in words_ for k in model.encode_words([w])[w]] for words_ in (["▁a", "▁b", "▁▁a", "\n", "b"], [], ["▁▁a"], ["▁b"])]
