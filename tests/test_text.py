from pyspark.sql import functions as F

from lexiforge.functions.text import html_to_text, term_histogram, term_positions, tokens
from lexiforge.functions.udfs import arrow_tokens, similarity_agg

DOCS = [(1, "One two, ONE."), (2, ""), (3, None), (4, "... !!"), (5, "l'été 2024 漢字 naïve"), (6, "a a a")]


def docs(spark):
    return spark.createDataFrame(DOCS, "doc_id bigint, content string")


def test_tokens(spark):
    got = {r.doc_id: r.t for r in docs(spark).select("doc_id", tokens("content").alias("t")).collect()}
    assert got[1] == ["one", "two", "one"] and got[2] == [] and got[3] is None and got[4] == []
    assert got[5] == ["l", "été", "2024", "漢字", "naïve"]


def test_analyzer_options(spark):
    d = docs(spark).where("doc_id = 1")
    assert d.select(tokens("content", case="preserve")).first()[0] == ["One", "two", "ONE"]
    assert d.select(tokens("content", stopwords=["one"])).first()[0] == ["two"]
    assert d.select(tokens("content", min_len=4)).first()[0] == []


def test_histogram_modes_agree(spark):
    a, b = ({tuple(r) for r in term_histogram(docs(spark), m).select("term", "doc_id", "tf").collect()} for m in ("explode", "arrow"))
    assert a == b and ("one", 1, 2) in a and ("a", 6, 3) in a and not {r for r in a if r[1] in (2, 3, 4)}


def test_positions(spark):
    got = {(r.term, r.doc_id): r.positions for r in term_positions(docs(spark)).collect()}
    assert got["one", 1] == [0, 2] and got["a", 6] == [0, 1, 2]


def test_html(spark):
    page = '<html><script>var t="</p>";</script><style>p{}</style><!-- <p>no</p> --><p>a &amp; b</p></html>'
    d = spark.createDataFrame([(page,), (None,)], "html string")
    kept, decoded = d.select(html_to_text("html"), html_to_text("html", "decode")).first()
    assert kept.split() == ["a", "&amp;", "b"] and decoded.split() == ["a", "&", "b"]


def test_plug_in_analyzer(spark):
    got = docs(spark).select(arrow_tokens("content", lambda t: t.split())).collect()
    assert got[0][0] == ["One", "two,", "ONE."] and got[2][0] is None


def test_demo_aggregate(spark):
    d = spark.createDataFrame([(1, 2, 2, 1), (1, 1, 3, 3)], "a long, b long, c long, d long")
    assert d.agg(similarity_agg("a", "b", "c", "d")).first()[0] == 0.5


def test_tokenizer_is_evaluated_once(spark):
    plan = term_histogram(docs(spark))._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("split(") == 1
    assert F is not None
