import corpus_pipeline
from seriesmend.llm.common import materialise
from llm_support import brute_pipeline

SF = "/root/testdata/sf0.001"


def test_stages_take_effect(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns, sizes = docs.columns, [docs.count()]
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = materialise(stage(spark, docs, SF))
        assert docs.columns == columns, name
        sizes.append(docs.count())
    assert sizes == sorted(sizes, reverse=True)
    got = {(r["doc_id"], r["text"]) for r in docs.collect()}
    start = [(r["doc_id"], r["text"]) for r in spark.read.parquet(f"{SF}/documents.parquet").collect()]
    items = [r["text"] for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    assert got == brute_pipeline(start, items)
    last = corpus_pipeline.STAGES[-1][1](spark, docs, SF)
    assert last.count() == len(got)
    assert {tuple(r) for r in corpus_pipeline.run(spark, SF).collect()} == {tuple(r) for r in last.collect()}


def test_edges(spark):
    """Null id, null and empty texts, an extra column, an empty table."""
    schema = "doc_id long, text string, lang string, source string, n_chars long, n_lines int"
    rows = [(1, "a plain english text with words", "en", "s", 31, 0), (None, "another text of some words", "en", "s", 26, 0), (2, None, None, None, None, 0), (3, "", "en", "s", 0, 0), (4, "1234", "en", "s", 4, 0)]
    for docs, left in ((spark.createDataFrame(rows, schema), {1, None}), (spark.createDataFrame([], schema), set())):
        for _, stage in corpus_pipeline.STAGES[:-1]:
            docs = materialise(stage(spark, docs, SF))
        assert {r["doc_id"] for r in docs.collect()} == left and docs.columns[-1] == "n_lines"


def test_language_decides(spark):
    """A long text under another language's label goes; a short one, an unknown label, or no label stays."""
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    english, german = "the cat and the dog were in the house with us ", "der hund und die katze waren mit uns im haus "
    rows = [(i, english * 4, "en") for i in range(40)] + [(100 + i, german * 4, "de") for i in range(40)]
    odd = [(200, german * 5, "en"), (201, german, "en"), (202, german * 5, None), (None, english * 5, "de"), (None, german * 5, "de"), (None, "12", "de"), (203, "34", "en")]
    docs = spark.createDataFrame([(*r, "s", len(r[1])) for r in rows + odd], schema)
    left = [tuple(r) for r in corpus_pipeline.identify_language(spark, docs, SF).collect()]
    gone = [odd[i] for i in (0, 3, 5, 6)]
    assert sorted(map(str, left)) == sorted(str((*r, "s", len(r[1]))) for r in rows + odd if r not in gone)


def test_no_language_learned(spark):
    """Labels all null: documents with letters stay."""
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    docs = spark.createDataFrame([(1, "some words", None, "s", 10), (2, "12", None, "s", 2), (3, None, None, "s", 0)], schema)
    assert [r["doc_id"] for r in corpus_pipeline.identify_language(spark, docs, SF).collect()] == [1]
