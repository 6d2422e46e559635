"""Passages of the mixing stage."""

from strtrend.llm import mixing


def test_passages_keep_their_white_space(spark):
    text = "  one two\n\nthree\tfour \r\n five six\n" * 20
    rows = [(i, text, 20 * 6, 7, 40 + i % 9) for i in range(20)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, size long, whole long, part long").selectExpr("doc_id", "'s' as source", "text", "size", "0L as source_size", "0D as target", "0L as whole", "part", "part as taken")
    got = {x.doc_id: x.text for x in mixing.repeated(docs).collect()}
    assert len(got) == 20
    for i, passage in got.items():
        assert passage in text and len(passage.split()) == 40 + i % 9 and passage == passage.strip()
