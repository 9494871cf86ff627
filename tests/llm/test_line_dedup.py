

from appprov.llm.line_dedup import line_dedup


def brute_force(rows, size=5, percent=80):
    """rows: (doc_id, text) -> cleaned texts, by comparing every line with every earlier one."""
    order = sorted(range(len(rows)), key=lambda i: (rows[i][0] is None, rows[i][0] or 0, i))
    earlier, out = [], {}
    for i in order:
        text = rows[i][1]
        if text is None:
            out[i] = None
            continue
        kept = []
        for line in text.split("\n"):
            words = line.encode().lower().split()
            if not words:
                kept.append(line)
                continue
            tokens = {tuple(words[j : j + size]) for j in range(max(1, len(words) - size + 1))}
            if not any(len(tokens & t) * 100 >= percent * len(tokens | t) for t in earlier):
                kept.append(line)
            earlier.append(tokens)
        out[i] = "\n".join(kept)
    return [out[i] for i in range(len(rows))]


def run(spark, rows, **options):
    df = spark.createDataFrame([(i, d, t) for i, (d, t) in enumerate(rows)], "i int, doc_id long, text string")
    return [r["text"] for r in sorted(line_dedup(df, **options).collect(), key=lambda r: r["i"])]


WORDS = [f"w{i}" for i in range(400)]


def line(start, n=60, change=()):
    words = [WORDS[(start + i) % 400] for i in range(n)]
    for c in change:
        words[c] = f"x{c}"
    return " ".join(words)


def test_near_copies_ties_and_odd_rows(spark):
    rows = [(5, line(0)), (3, line(0, change=[7])), (9, line(0, change=[40])), (9, line(0, change=[40])), (1, "a b\n\nA  b\nc"), (None, "c\nd"), (2, None), (4, ""),
            (7, line(100) + "\n" + line(100, change=[0]) + "\n" + line(100, 59)), (8, "x " * 3000), (11, "x " * 3001)]
    assert run(spark, rows) == brute_force(rows)


def test_dense_group(spark):
    rows = [(i, line(0, 80, change=[(7 * i) % 80] if i else [])) for i in range(60)] + [(100 + i, line(5 * i, 50) + "\n" + line(0, 30)) for i in range(40)]
    assert run(spark, rows) == brute_force(rows)


def test_empty_and_clashing_columns(spark):
    df = spark.createDataFrame([], "doc_id long, text string, token long, key string, n int, `_out` int")
    assert line_dedup(df).columns == df.columns + ["n_lines", "n_removed"] and line_dedup(df).count() == 0


def test_given_documents(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = [(r["doc_id"], r["text"]) for r in docs.orderBy("doc_id").collect()]
    got = {r["doc_id"]: r["text"] for r in line_dedup(docs).collect()}
    assert [got[d] for d, _ in rows] == brute_force(rows)


def test_result_columns_give_way(spark):
    df = spark.createDataFrame([(1, "a b", 5, "x"), (2, "a b", 6, "y")], "doc_id long, text string, n_lines int, N_Removed string")
    got = line_dedup(df)
    assert got.columns == ["doc_id", "text", "n_lines", "n_removed"]
    assert sorted(tuple(r) for r in got.collect()) == [(1, "a b", 1, 0), (2, "", 1, 1)]


def test_rows_keep_their_names(spark, tmp_path):
    """However a later job splits the files, rows are the same rows."""
    from appprov.llm.common import identified

    spark.range(5000).selectExpr("id as doc_id", "repeat('x', 50) as text").repartition(5).write.parquet(str(tmp_path / "docs"))

    def names(at_once):
        spark.conf.set("spark.sql.files.maxPartitionBytes", at_once)
        return {(r["_f"], r["_i"]): r["doc_id"] for r in identified(spark.read.parquet(str(tmp_path / "docs"))).collect()}

    before = spark.conf.get("spark.sql.files.maxPartitionBytes")
    try:
        few, many = names("128m"), names("4k")
    finally:
        spark.conf.set("spark.sql.files.maxPartitionBytes", before)
    assert few == many and len(few) == 5000
