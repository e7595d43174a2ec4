"""Each stage of the pipeline against a plain version of it, on what its predecessor kept."""

import hashlib
from array import array

import duckdb
import pytest

import corpus_pipeline
from lpindex.llm import pieces, toxicity
from lpindex.llm.oracles import OP3, OP10
from tests.llm.test_near_dedup import brute
from tests.llm.test_pieces import plain

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def kept(spark, tmp_path_factory):
    """The rows that go into each stage and those that come out at the end."""
    docs, out = spark.read.parquet(f"{SF}/documents.parquet"), []
    for i, (_, stage) in enumerate(corpus_pipeline.STAGES):
        out.append(docs.toPandas().sort_values("doc_id").reset_index(drop=True))
        path = str(tmp_path_factory.mktemp("stage") / str(i))
        stage(spark, docs, SF).write.parquet(path)
        docs = spark.read.parquet(path)
    return [*out, docs.toPandas().sort_values("doc_id").reset_index(drop=True)]


def sql(query, documents):
    con = duckdb.connect()
    con.register("documents", documents)
    con.sql(f"CREATE VIEW benchmark AS SELECT * FROM '{SF}/benchmark.parquet'")
    return con.sql(query).df().sort_values("doc_id").reset_index(drop=True)


def test_columns(kept):
    assert all(list(k.columns) == list(kept[0].columns) for k in kept[:5])
    assert [len(k) for k in kept] == sorted([len(k) for k in kept], reverse=True)


def test_toxic_go(spark, kept):
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    scored = toxicity.score(docs, toxicity.fit(docs, labels)).where("predicted = 1").toPandas()
    assert set(kept[0].doc_id) - set(kept[1].doc_id) == set(scored.doc_id) and len(scored)


def test_lines_go(kept):
    want = sql(OP10, kept[1])
    assert kept[2].doc_id.tolist() == want.doc_id.tolist()
    assert [hashlib.sha256(t.encode()).hexdigest() for t in kept[2].text] == want.kept_sha256.tolist()
    assert kept[2].n_chars.tolist() == [len(t) for t in kept[2].text]


def test_near_duplicates_go(kept):
    want = brute(kept[2].doc_id.tolist(), kept[2].text.tolist())
    assert kept[3].doc_id.tolist() == [d for d, w in zip(kept[2].doc_id, want, strict=True) if d == w]


def test_contaminated_go(kept):
    found = sql(OP3, kept[3])
    assert kept[4].doc_id.tolist() == found.doc_id[~found.contaminated].tolist()


def test_encoded(kept):
    own = pieces.load()
    for row, text in zip(kept[5].itertuples(), kept[4].text, strict=True):
        ids = plain(text, own)
        assert (row.n_tokens, row.ids_sha256, row.decoded_equal) == (len(ids), hashlib.sha256(array("i", ids).tobytes()).hexdigest(), True)


ODD_COLUMNS = ["n_words", "n_hit", "n_items", "items", "word_spans", "byte_spans", "score", "predicted", "n_lines", "n_removed", "n_tokens", "ids", "bands", "no", "k1", "__x"]


def test_stages_on_odd_tables(spark):
    """Nulls, empty and long texts, repeated rows and columns called like the operators' own results."""
    long = " ".join(f"w{i}" for i in range(4000))
    item = spark.read.parquet(f"{SF}/benchmark.parquet").where("length(text) > 200").orderBy("item_id").first().text
    rows = [(1, None), (2, ""), (2, ""), (None, "some plain words of a text that is alone"), (3, long), (4, long.replace("w2000 ", "other ")), (None, None), (5, item), (6, "one line of five words\none line of five words\nx")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "'en' as lang", "length(text) as n_chars", *[f"concat('own ', doc_id) as `{c}`" for c in ODD_COLUMNS])
    want = {"toxicity": len(rows), "line dedup": len(rows), "near dedup": 7, "decontamination": len(rows) - 1}
    for name, stage in corpus_pipeline.STAGES:
        got = stage(spark, docs, SF)
        assert stage(spark, docs.limit(0), SF).count() == 0
        if name == "sentencepiece":
            assert got.count() == len(rows) and got.where("not decoded_equal").count() == 0
            continue
        assert got.columns == docs.columns, name
        assert got.count() == want[name], name
        assert got.where(" or ".join(f"not `{c}` <=> concat('own ', doc_id)" for c in ODD_COLUMNS)).count() == 0, name
    lines = corpus_pipeline.drop_lines(spark, docs, SF).where("doc_id = 6").first()
    assert (lines.text, lines.n_chars) == ("one line of five words\nx", 24)
    bare = corpus_pipeline.drop_lines(spark, docs.select("doc_id", "text"), SF)
    assert bare.columns == ["doc_id", "text"] and bare.count() == len(rows)
