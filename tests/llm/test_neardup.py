"""Near duplicates: the operator's own threshold."""

from motif_engine.llm import neardup


def test_pairs_from_80_percent_are_linked_by_default(spark):
    """104 words give 100 shingles; ten words changed at the end leave 90 of 110 in common, and twelve 88 of 112."""
    words = [f"w{i}" for i in range(104)]
    change = lambda n: " ".join(words[:-n] + [f"x{i}" for i in range(n)])
    for n, linked in ((10, True), (12, False)):
        docs = spark.createDataFrame([(1, " ".join(words)), (2, change(n))], "doc_id long, text string")
        assert (neardup.keep_one(docs).count() == 1) == linked
        assert neardup.keep_one(docs, percent=85).count() == 2
