"""Line dedup on small odd tables; whole tables are compared with SQL in test_queries."""

from lpindex.llm import line_dedup


def run(spark, rows, **options):
    docs = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "5 as n_lines", "'x' as no", "1 as k1")
    out = line_dedup.dedup(docs, **options)
    assert out.columns == ["doc_id", "text", "no", "k1", "n_lines", "n_removed"]
    return {(r.doc_id, r.text, r.n_lines, r.n_removed) for r in out.collect()}


def test_edits(spark):
    base = "one two three four five six"
    rows = [
        (1, base),
        (2, "one two three four five  six \n\nkeep me"),  # equal but for white space
        (3, "one two CHANGED four five six"),
        (4, "zero one two three four five six"),
        (5, "one two three four five"),
        (6, "one two three four A B"),  # two edits
        (7, "one two three four five six seven eight"),  # two edits from all before
        (8, "a b c d"),
        (9, "a b c X"),  # too short for near matches
        (10, "keep me"),
    ]
    got = run(spark, rows)
    assert got == {
        (1, base, 1, 0), (2, "\nkeep me", 3, 1), (3, "", 1, 1), (4, "", 1, 1), (5, "", 1, 1), (6, "one two three four A B", 1, 0),
        (7, "one two three four five six seven eight", 1, 0), (8, "a b c d", 1, 0), (9, "a b c X", 1, 0), (10, "", 1, 1),
    }


def test_nulls_and_repeats(spark):
    rows = [(1, None), (2, ""), (None, "x y"), (3, "x y\nx y"), (4, "\n\n"), (5, "q\n"), (5, "q\n")]
    got = run(spark, rows)
    assert got == {(1, None, 0, 0), (2, "", 1, 0), (None, "", 1, 1), (3, "x y", 2, 1), (4, "\n\n", 3, 0), (5, "q\n", 2, 0)}
    docs = spark.createDataFrame([], "doc_id long, text string")
    assert line_dedup.dedup(docs).count() == 0


def test_long_line(spark):
    words = [f"w{i}" for i in range(3000)]
    rows = [(1, " ".join(words)), (2, " ".join(words[:1500] + words[1501:]))]
    assert run(spark, rows) == {(1, rows[0][1], 1, 0), (2, "", 1, 1)}
