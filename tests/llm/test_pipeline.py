import random

import corpus_pipeline as pipeline
from pyspark.sql import functions as F

SF = "/root/testdata/sf0.01"
COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def test_stages_keep_the_columns_and_their_promise(spark, tmp_path):
    docs, clean = spark.read.parquet(f"{SF}/documents.parquet"), None
    for number, (name, stage) in enumerate(pipeline.STAGES):
        out = stage(spark, docs, SF)
        out.write.parquet(str(tmp_path / str(number)))
        after = spark.read.parquet(str(tmp_path / str(number)))
        assert set(COLUMNS) <= set(after.columns)
        if number < len(pipeline.STAGES) - 1:
            assert after.columns == COLUMNS and after.count() >= 0.85 * docs.count(), name
            assert after.select("doc_id").subtract(docs.select("doc_id")).count() == 0
        docs, clean = after, docs
    assert docs.where("taken <= 0").count() == 0 and docs.count() <= clean.count()


def test_planted_cases(spark):
    r = random.Random(11)
    base = spark.read.parquet(f"{SF}/documents.parquet")
    item = spark.read.parquet(f"{SF}/benchmark.parquet").first()["text"]
    words = [w for row in base.where("lang = 'en'").limit(40).collect() for w in row["text"].split()]
    prose = lambda n: " ".join(r.choice(words) for _ in range(n))
    passage, one = prose(70), prose(200)
    edited = one.split()
    edited[100] = "changed"
    rows = [(9001, one), (9002, one), (9003, " ".join(edited)), (9004, f"{prose(90)} {passage} {prose(90)}"), (9005, f"{prose(90)} {passage} {prose(90)}"), (9006, f"{prose(80)} {item} {prose(80)}"), (9007, "123 !!!"), (9008, prose(150)), (9009, None)]
    planted = spark.createDataFrame([(i, t, "en", "planted", len(t or "")) for i, t in rows], "doc_id bigint, text string, lang string, source string, n_chars bigint")
    docs = base.unionByName(planted)
    steps = dict(pipeline.STAGES)
    kept = lambda df: {x["doc_id"]: x["text"] for x in df.where("doc_id >= 9000").collect()}
    spoken = kept(steps["language_id"](spark, docs, SF))
    assert set(spoken) == {9001, 9002, 9003, 9004, 9005, 9006, 9008}
    single = kept(steps["simhash_near_dedup"](spark, docs.where("text is not null"), SF))
    assert 9001 in single and not {9002, 9003} & set(single) and {9004, 9005, 9006, 9008} <= set(single)
    cut = kept(steps["suffix_array_dedup"](spark, docs, SF))
    assert passage in cut[9004] and passage not in cut[9005] and cut[9008] == dict(rows)[9008] and 9002 not in cut
    clean = kept(steps["benchmark_decontamination"](spark, docs, SF))
    assert 9006 not in clean and {9001, 9004, 9008, 9009} <= set(clean)
    mixed = steps["mixing"](spark, docs, SF)
    assert mixed.where(F.col("taken") > 2 * F.col("size")).count() == 0


def test_stages_survive_odd_tables(spark):
    schema = "doc_id bigint, text string, lang string, source string, n_chars bigint, target string, component_id string"
    rows = [(1, None, None, None, None, "t", "c"), (None, "Some words here", "en", None, 3, "t", "c"), (2, "", "en", "s", 0, "t", "c"), (5, "the same text twice", "en", "t", 19, "t", "c"), (5, "the same text twice", "en", "t", 19, "t", "c")]
    for data in (rows, []):
        for name, stage in pipeline.STAGES:
            out = stage(spark, spark.createDataFrame(data, schema), SF)
            assert out.count() <= len(data), name


def test_near_duplicates_are_judged_row_by_row(spark):
    r = random.Random(5)
    prose = lambda: " ".join(f"w{r.randrange(4000)}" for _ in range(120))
    near = lambda text: " ".join([*text.split()[:-1], "changed"])
    a, b, c, d, e = (prose() for _ in range(5))
    rows = [(1, a), (None, near(a)), (None, b), (None, near(b)), (None, b), (None, c), (2, d), (7, near(d)), (7, e), (8, near(e))]
    docs = spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in rows], "doc_id bigint, text string, lang string, source string, n_chars bigint")
    got = [(x["doc_id"], x["text"]) for x in dict(pipeline.STAGES)["simhash_near_dedup"](spark, docs, SF).collect()]
    nameless = [t for i, t in got if i is None]
    assert len(nameless) == 2 and c in nameless and set(nameless) & {b, near(b)}
    assert sorted((i, t) for i, t in got if i) == [(1, a), (2, d), (7, e)]
