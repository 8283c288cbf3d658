"""The pipeline's stages: what each drops is what its rule says, clean documents stay."""

import os

import corpus_pipeline
from netrecur.llm import common
from netrecur.llm.common import clear_staged, stage
from netrecur.llm.exact_dedup import drop_copies
from netrecur.llm.near_dedup import drop_near_duplicates, near_duplicates

WORDS = [f"word{i}" for i in range(300)]


def test_stages(spark, tmp_path):
    sf = str(tmp_path)
    plain = [(i, " ".join(WORDS[(i * 7 + j * (i % 5 + 1)) % 300] for j in range(80)), "en", "s", 1) for i in range(100, 160)]
    toxic = [(i, " ".join("scum" if j % 9 == 0 else WORDS[(i * 11 + j * 3) % 300] for j in range(80)), "en", "s", 1) for i in range(200, 260)]
    copy = (300, plain[0][1].replace(" ", "  "), None, None, None)
    near = (301, plain[1][1] + " tail", "en", "s", 2)
    bench = " ".join(f"bench{i}" for i in range(30))
    leak = (302, bench + " " + " ".join(f"own{i}" for i in range(60)), "en", "s", 3)
    null = (303, None, None, None, None)
    docs = spark.createDataFrame([*plain, *toxic, copy, near, leak, null], "doc_id bigint, text string, lang string, source string, n_chars bigint")
    docs.write.parquet(f"{sf}/documents.parquet")
    spark.createDataFrame([(r[0], 1, 0) for r in plain[:50]] + [(r[0], 1, 1) for r in toxic[:50]], "doc_id bigint, quality int, toxic int").write.parquet(f"{sf}/labels.parquet")
    spark.createDataFrame([(1, bench)], "item_id bigint, text string").write.parquet(f"{sf}/benchmark.parquet")
    at, seen = spark.read.parquet(f"{sf}/documents.parquet"), {}
    for name, step in corpus_pipeline.STAGES[:-1]:
        after = stage(step(spark, at, sf), name)
        assert after.columns == docs.columns
        seen[name] = {r.doc_id for r in at.select("doc_id").collect()} - {r.doc_id for r in after.select("doc_id").collect()}
        at = after
    assert seen["toxicity"] == {r[0] for r in toxic}
    assert seen["exact_dedup"] == {300} and 301 in seen["near_dedup"] and 303 not in seen["near_dedup"] and seen["decontamination"] == {302}
    packed = corpus_pipeline.run(spark, sf)
    assert {r.doc_id for r in packed.select("doc_id").distinct().collect()} == {r.doc_id for r in at.select("doc_id").collect()}
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "exact_dedup", "near_dedup", "decontamination", "best_fit_packing"]


CLASHING = "doc_id bigint, text string, score double, kept string, n_words int, gone_id string, lang string, `a b` string"


def run_on(spark, sf, docs, labels=(), benchmark=()):
    spark.createDataFrame(docs, CLASHING).write.parquet(f"{sf}/documents.parquet")
    spark.createDataFrame(labels, "doc_id bigint, quality int, toxic int").write.parquet(f"{sf}/labels.parquet")
    spark.createDataFrame(benchmark, "item_id bigint, text string").write.parquet(f"{sf}/benchmark.parquet")
    return corpus_pipeline.run(spark, sf)


def test_edges(spark, tmp_path):
    more = (0.5, "x", None, None, None, "y")
    docs = [
        (1, "one two  three", *more), (2, "one two three", *more), (2, "one two three", *more), (None, "one two three", *more),
        (3, None, None, None, None, None, None, None), (4, "", *more), (5, " \t", *more), (None, None, *more),
        (6, "word " * 60_000, *more), (7, "É" * 9_000, *more), (8, "lone", *more), (8, "other words", *more),
    ]
    packed = run_on(spark, f"{tmp_path}/a", docs, benchmark=[(1, "lone"), (2, None), (None, "")])
    rows = packed.collect()
    kept = sorted({(r.doc_id is None, r.doc_id or 0) for r in rows})
    # Of the texts alike 1 stays; of the empty ones 3; 5 is one space; 8 loses "lone" to the benchmark and keeps its other row.
    assert kept == [(False, 1), (False, 3), (False, 5), (False, 6), (False, 7), (False, 8)]
    assert sum(r.doc_id == 8 for r in rows) == 1 and all(len(r.ids) == 4 * r.length for r in rows)
    spaces = {}
    for r in rows:
        spaces.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for places in spaces.values():
        places.sort()
        assert all(a + n == b for (a, n), (b, _) in zip(places, places[1:], strict=False)) and places[0][0] == 0 and sum(n for _, n in places) <= 2048


def test_empty_tables(spark, tmp_path):
    assert run_on(spark, f"{tmp_path}/none", []).count() == 0
    one = run_on(spark, f"{tmp_path}/one", [(1, "some text", 0.5, "x", None, None, None, None)]).collect()
    assert [(r.doc_id, r.piece, r.start, r.offset) for r in one] == [(1, 0, 0, 0)]


def test_near_copies_are_those_of_the_query(spark, tmp_path):
    """The stage drops what the near-dedup query drops, on the documents it is given."""
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    left = {r.doc_id for r in corpus_pipeline.near_dedup(spark, docs, "").select("doc_id").collect()}
    assert left == {r.doc_id for r in near_duplicates(docs, size=2).where("kept").collect()}


def test_many_ids_are_not_broadcast(spark, monkeypatch):
    """Ids over the limit reach the documents as a bit table, 16 bits each, and what is dropped stays the same."""
    docs = spark.range(200_000).selectExpr("if(id = 7, null, id) as doc_id", "concat('text ', id div 2) as text")
    gone = stage(docs.where("doc_id is null or doc_id % 3 = 0").selectExpr("doc_id as gone_id", "if(doc_id % 2 = 0, xxhash64(text), 0) as gone_hash"), "gone")

    def fits(rows):
        return ~(common.F.xxhash64(rows["text"]) != common.F.col("gone_hash"))

    left = {}
    for limit in (1 << 30, 1_000):
        monkeypatch.setattr(common, "BROADCAST_IDS", limit)
        rest = common.without(docs, "doc_id", gone, fits)
        left[limit] = sorted(r.doc_id if r.doc_id is not None else -1 for r in rest.collect())
    assert left[1_000] == left[1 << 30] and len(left[1_000]) == 200_000 - 33_334
    plan = rest._jdf.queryExecution().optimizedPlan().toString()
    assert "bitmap_construct_agg" in plan and 100 * 100_000 <= 16 << 20
    near = common.near_ids(docs, "doc_id", stage(gone.where("gone_id is not null").select("gone_id"), "ids"))
    held = {r.doc_id for r in near.collect()}
    assert {r.gone_id for r in gone.where("gone_id is not null").collect()} <= held and len(held) < 90_000


def test_stages_drop_the_same_however_ids_travel(spark, monkeypatch):
    docs = stage(spark.read.parquet("/root/testdata/sf0.001/documents.parquet"), "docs")
    few = [sorted(r.doc_id for r in f(docs).collect()) for f in (drop_copies, drop_near_duplicates)]
    monkeypatch.setattr(common, "BROADCAST_IDS", 0)
    assert [sorted(r.doc_id for r in f(docs).collect()) for f in (drop_copies, drop_near_duplicates)] == few


def test_staged_tables_can_be_cleared(spark):
    kept = stage(spark.range(3), "some")
    path = kept.inputFiles()[0].removeprefix("file://").removeprefix("file:")
    assert kept.count() == 3 and os.path.exists(path)
    clear_staged(spark)
    assert not os.path.exists(path)
