import os
import shutil

import corpus_pipeline
from appprov.llm.common import table
from tests.llm.test_line_dedup import brute_force as lines_brute
from tests.llm.test_operators import check_packing, contaminated_brute, simhash_brute


def test_stages_against_brute_force(spark, sf):
    docs = table(spark, sf, "documents")
    rows = lambda df: [(r["doc_id"], r["text"]) for r in df.orderBy("doc_id").collect()]
    names = [n for n, _ in corpus_pipeline.STAGES]
    out = {}
    for name, stage in corpus_pipeline.STAGES:
        before = docs
        docs = corpus_pipeline.written(stage(spark, docs, sf), name)
        out[name] = (before, docs)
        if name != names[-1]:
            assert docs.columns == before.columns
    labels = {r["doc_id"]: r["quality"] for r in table(spark, sf, "labels").collect()}
    kept = {d for d, _ in rows(out["quality"][1])}
    assert sum(labels[d] == 1 and d not in kept for d in labels) <= 0.02 * len(labels)
    before, after = out["lines"]
    assert [t for _, t in rows(after)] == lines_brute(rows(before))
    before, after = out["near_duplicates"]
    prints, root = simhash_brute(rows(before))
    first = {}
    for (d, _), p in zip(rows(before), prints):
        first.setdefault(root[p], d)
    assert [d for d, _ in rows(after)] == sorted(first.values())
    before, after = out["decontamination"]
    items = [(r["item_id"], r["text"]) for r in table(spark, sf, "benchmark").collect()]
    assert [d for d, _ in rows(after)] == sorted(x[0] for x in contaminated_brute(rows(before), items) if not x[-1])
    before, after = out["packing"]
    check_packing(rows(before), after.collect(), 4096)


ODD = [
    (1, "alpha beta gamma delta epsilon zeta eta theta\nsecond line of the first text here", 5), (2, None, None), (3, "", 0), (None, "words of a row without any number at all", 3), (1, "alpha beta gamma delta epsilon zeta eta theta\nsecond line of the first text here", 5),
    (4, "long " * 30_000, 7), (5, " \n\t", 3), (None, None, 1),
]
CLASHING = "doc_id long, text string, n_chars long, score double, n_removed string, N_LINES int, n_hit long, n_words long, spans string, items int, fp long, id string, `_f` int, `_text` int, key string, component string"


def odd(spark, rows):
    return spark.createDataFrame([(d, t, n, 0.5, "a", i, 1, 2, "s", 3, 4, "x", 5, 6, "k", "c") for i, (d, t, n) in enumerate(rows)], CLASHING)


def test_stages_on_odd_rows_and_clashing_columns(spark, sf):
    docs = odd(spark, ODD)
    pairs = lambda df: sorted(((r["doc_id"], r["text"]) for r in df.collect()), key=str)
    kept = {name: stage(spark, docs, sf) for name, stage in corpus_pipeline.STAGES}
    for name, out in kept.items():
        if name != "packing":
            assert out.columns == docs.columns
            assert {r["N_LINES"] for r in out.collect()} <= set(range(len(ODD))) and {r["score"] for r in out.collect()} == {0.5}
    scores = {r["doc_id"]: r["score"] for r in corpus_pipeline.quality.quality(docs.where("doc_id is not null"), table(spark, sf, "labels")).collect()}
    assert [d for d, _ in pairs(kept["quality"]) if d is not None] == [d for d, _ in sorted(((d, t) for d, t, _ in ODD), key=str) if d is not None and scores[d] >= 0.3]
    in_order = [(d, t) for d, t, _ in ODD]
    cleaned = {r["N_LINES"]: (r["doc_id"], r["text"], r["n_chars"]) for r in kept["lines"].collect()}
    copies = sorted(cleaned[i][1] for i in (0, 4))  # of equal rows either stays whole
    assert copies == ["", in_order[0][1]] and [cleaned[i][1] for i in (1, 2, 3, 5, 6, 7)] == [in_order[i][1] for i in (1, 2, 3, 5, 6, 7)]
    assert sorted(cleaned[i][2] for i in (0, 4)) == [0, 5] and cleaned[1][2] is None
    assert pairs(kept["near_duplicates"]) == sorted([(1, in_order[0][1]), (2, None), (None, in_order[3][1]), (4, in_order[5][1])], key=str)
    assert pairs(kept["decontamination"]) == sorted(in_order, key=str)
    check_packing(in_order, kept["packing"].collect(), 4096)


def test_empty_tables_and_the_whole_run(spark, sf, tmp_path):
    os.mkdir(tmp_path / "in")
    for name in ("labels", "benchmark"):
        shutil.copy(f"{sf}/{name}.parquet", tmp_path / "in")
    odd(spark, ODD).write.parquet(str(tmp_path / "in" / "documents.parquet"))
    whole = corpus_pipeline.run(spark, str(tmp_path / "in")).collect()
    assert {r["doc_id"] for r in whole} <= {1, 2, 4, None} and all(r["length"] <= 4096 for r in whole)
    shutil.rmtree(tmp_path / "in" / "documents.parquet")
    odd(spark, []).write.parquet(str(tmp_path / "in" / "documents.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path / "in")).count() == 0
