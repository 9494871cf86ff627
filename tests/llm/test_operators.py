import hashlib
import random
import re
import zlib

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from appprov.llm import best_fit, decontamination, exact_dedup, quality, quotation, simhash, token_output, tokens, toxicity, url_filter

ODD = [(1, None), (2, ""), (3, " \n\t"), (4, "A b"), (5, "a B"), (6, "ab"), (None, "ab"), (7, "x " * 40_000), (4, "A b"), (8, "É é ß 漢字 <|endoftext|> can't, won't.")]


def frame(spark, rows):
    """Documents with columns whose names the operators use, too."""
    return spark.createDataFrame([(d, t, i, "k") for i, (d, t) in enumerate(rows)], "doc_id long, text string, row int, key string").repartition(3)


def documents(spark, sf):
    return [(r["doc_id"], r["text"]) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]


# exact dedup


def exact_brute(rows):
    groups = {}
    norm = lambda t: re.sub("[\x20\x09-\x0d]", "", t or "")
    for i, (d, t) in enumerate(rows):
        groups.setdefault(norm(t), []).append((-len(t or ""), d is None, d or 0, i))
    out = []
    for d, t in rows:
        g = groups[norm(t)]
        best = min(g)
        out.append((d, None if best[1] else best[2], len(g), hashlib.sha256(norm(t).encode()).hexdigest()))
    return sorted(out, key=str)


@pytest.mark.parametrize("given", [False, True])
def test_exact_dedup(spark, sf, given):
    rows = documents(spark, sf) if given else ODD
    got = exact_dedup.exact_dedup(frame(spark, rows)).collect()
    assert sorted(((r["doc_id"], r["keep_id"], r["group_size"], r["text_sha256"]) for r in got), key=str) == exact_brute(rows)
    assert sum(r["kept"] for r in got) == len({r["text_sha256"] for r in got})


def test_empty_tables(spark):
    empty = spark.createDataFrame([], "doc_id long, text string, label int")
    bench = spark.createDataFrame([], "item_id long, text string")
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    for out in (
        exact_dedup.exact_dedup(empty), simhash.simhash_groups(empty), best_fit.best_fit_packing(empty), decontamination.decontaminate(empty, bench), token_output.packed_tokens(empty),
        quality.quality(empty, labels), toxicity.toxicity(empty, labels), quotation.quotation_links(spark.createDataFrame([], "conv_id long, turn long, role string, text string")),
    ):
        assert out.count() == 0
    url_filter.filter_urls(spark.createDataFrame([], "page_id long, url string, fetched date"), spark.createDataFrame([], "pattern string, verdict string, action string, at date")).count()


# SimHash


def simhash_brute(rows):
    def fp(t):
        words = [w for w in re.split("[\x20\x09-\x0d]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or "")) if w]
        if not words:
            return 0
        grams = [" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))]
        hashes = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
        return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))

    prints = [fp(t) for _, t in rows]
    known = sorted(set(prints))
    return prints, simhash_components(known, 3)


def simhash_components(known, budget):
    up = {p: p for p in known}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for i, a in enumerate(known):
        for b in known[:i]:
            if (a ^ b).bit_count() <= budget:
                up[find(a)] = find(b)
    return {p: find(p) for p in known}


@pytest.mark.parametrize("given", [False, True])
def test_simhash(spark, sf, given):
    rows = documents(spark, sf) if given else ODD
    prints, root = simhash_brute(rows)
    least = {}
    for (d, _), p in zip(rows, prints):
        if d is not None:
            least[root[p]] = min(d, least.get(root[p], d))
    want = sorted(((d, f"{p:016x}", least.get(root[p])) for (d, _), p in zip(rows, prints)), key=str)
    got = sorted(((r["doc_id"], r["fingerprint"], r["component_id"]) for r in simhash.simhash_groups(frame(spark, rows)).collect()), key=str)
    assert got == want


@pytest.mark.parametrize("most_in_cell", [4, 1 << 15])
def test_trie_join_on_dense_prints(spark, most_in_cell):
    r = random.Random(5)
    seeds = [r.getrandbits(64) for _ in range(12)]
    known = {s for s in seeds}
    for s in seeds:
        x = s
        for _ in range(60):
            x ^= sum(1 << b for b in r.sample(range(64), r.choice((1, 2, 3, 4))))
            known.add(x)
    known = sorted(known)
    signed = [(p - (1 << 64) if p >> 63 else p, i) for i, p in enumerate(known)]
    edges = simhash.links(spark.createDataFrame(signed, "fp long, id long"), 3, most_in_cell).collect()
    assert all(True for _ in edges)
    stars = {i: i for i in range(len(known))}
    changed = True
    while changed:
        changed = False
        for e in edges:
            m = min(stars[e["a"]], stars[e["b"]])
            changed |= stars[e["a"]] != m or stars[e["b"]] != m
            stars[e["a"]] = stars[e["b"]] = m
    root = simhash_components(known, 3)
    assert [stars[i] for i in range(len(known))] == [min(j for j in range(len(known)) if root[known[j]] == root[p]) for p in known]


def test_rows_without_ids_link(spark, monkeypatch):
    prints = [(1, 0), (None, 0b111), (3, 0b111111), (None, 1 << 40 | 0xFFFF)]
    monkeypatch.setattr(simhash, "signatures", lambda docs, words: docs.select("doc_id", F.col("fp")))
    got = simhash.simhash_groups(spark.createDataFrame(prints, "doc_id long, fp long")).collect()
    assert sorted((r["doc_id"] or 0, int(r["fingerprint"], 16), r["component_id"] or 0) for r in got) == [(0, 0b111, 1), (0, 1 << 40 | 0xFFFF, 0), (1, 0, 1), (3, 0b111111, 1)]


# decontamination


def contaminated_brute(rows, items, window=13):
    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    words = lambda t: word.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    windows = {}
    for i, t in items:
        w = words(t)
        for at in range(max(1, len(w) - window + 1)) if w else ():
            windows.setdefault(tuple(w[at : at + window]), set()).add("" if i is None else str(i))
    sizes = {len(w) for w in windows}
    out = []
    for d, t in rows:
        w = words(t)
        hit, owners = set(), set()
        for n in sizes:
            for at in range(len(w) - n + 1):
                if (own := windows.get(tuple(w[at : at + n]))) is not None:
                    owners |= own
                    hit |= set(range(at, at + n))
        out.append((d, len(w), len(hit), len(owners), hashlib.sha256(",".join(sorted(owners)).encode()).hexdigest(), len(hit) > 0 and 20 * len(hit) >= len(w)))
    return sorted(out, key=str)


@pytest.mark.parametrize("block_bytes", [1000, 4 << 20])
def test_decontamination(spark, sf, block_bytes):
    rows = documents(spark, sf)[:60]
    items = [(r["item_id"], r["text"]) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    long = "one two three four five six seven eight nine ten eleven twelve thirteen fourteen fifteen"
    items += [(None, "solo"), (900, "Two words"), (901, long), (902, None), (903, " ... "), (904, long), (900, "Two words"), (7, "pad pad"), (7, "solo two")]
    rows += ODD + [(50, f"x {long.upper()}! y"), (51, "solo-two words. " + "pad " * 60), (52, long.rsplit(" ", 3)[0]), (53, "pad " * 5000 + items[0][1])]
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = decontamination.decontaminate(frame(spark, rows), bench, block_bytes=block_bytes).collect()
    assert sorted(((r["doc_id"], r["n_words"], r["n_hit"], r["n_items"], r["items_sha256"], r["contaminated"]) for r in got), key=str) == contaminated_brute(rows, items)


# packing and tokens


def whole_ids(texts):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(tokens.word_bpe())
    return [t.encode(x or "", add_special_tokens=False).ids + [1] for x in texts]


def test_word_cache_gives_the_ids_of_whole_texts(spark, sf):
    texts = [t for _, t in documents(spark, sf)] + [t for _, t in ODD] + ["l'été, d'où; ΟΔΟΣ. İ ﬁn éa <|ENDOFTEXT|>. é…, …, a\x85b a\x1cb 12,3. !!a*** WON'T.", "a\x00b"]
    coder = tokens.WordCoder(tokens.word_bpe())
    coder.MOST = 500
    got = [np.frombuffer(x, "<u4").tolist() + [1] for x in coder.encode([None if t is None else t.encode() for t in texts])]
    assert got == whole_ids(texts)


def check_packing(rows, got, capacity):
    ids = whole_ids([t for _, t in rows])
    want = sorted((str(d), k, at, len(x[at : at + capacity]), zlib.crc32(np.array(x[at : at + capacity], "<u4").tobytes())) for (d, _), x in zip(rows, ids) for k, at in enumerate(range(0, len(x), capacity)))
    assert sorted((str(r["doc_id"]), r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in got) == want
    bins = {}
    for r in got:
        bins.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for b in bins.values():
        at = 0
        for offset, n in sorted(b):
            assert offset == at
            at += n
        assert at <= capacity
    return len(bins)


@pytest.mark.parametrize("capacity", [64, 4096])
def test_best_fit_packing(spark, sf, capacity):
    rows = documents(spark, sf) + ODD
    got = best_fit.best_fit_packing(frame(spark, rows), capacity).collect()
    lengths = {}
    for r in got:
        lengths[r["length"]] = lengths.get(r["length"], 0) + 1
    assert check_packing(rows, got, capacity) <= best_fit.lower_bound(lengths, capacity) * 1.01 + 1


def test_reduction_keeps_the_optimum():
    def optimum(items, capacity):
        items = sorted(items, reverse=True)
        best = len(items)

        def place(i, rooms):
            nonlocal best
            if len(rooms) >= best:
                return
            if i == len(items):
                best = len(rooms)
                return
            for k in {r: k for k, r in enumerate(rooms) if r >= items[i]}.values():
                place(i + 1, rooms[:k] + [rooms[k] - items[i]] + rooms[k + 1 :])
            place(i + 1, rooms + [capacity - items[i]])

        place(0, [])
        return best

    r = random.Random(3)
    for _ in range(300):
        capacity = r.choice((10, 20, 30))
        items = [r.randint(1, capacity) for _ in range(r.randint(1, 9))]
        counts = {s: items.count(s) for s in items}
        fixed, rest = best_fit.reduce_by_dominance(counts, capacity)
        assert all(sum(c) <= capacity for c, _ in fixed)
        left = [s for s, n in rest.items() for _ in range(n)]
        assert sorted(left + [s for c, n in fixed for _ in range(n) for s in c]) == sorted(items)
        assert sum(n for _, n in fixed) + optimum(left, capacity) == optimum(items, capacity)
        assert best_fit.lower_bound(counts, capacity) <= optimum(items, capacity)


@pytest.mark.parametrize("window", [3000, 1 << 22])
def test_token_output_round_trip(spark, sf, window, tmp_path):
    rows = documents(spark, sf) + ODD
    packed = token_output.packed_tokens(frame(spark, rows), window=window, capacity=256)
    token_output.write_matrices(packed, str(tmp_path / "out"))
    got = spark.read.parquet(str(tmp_path / "out")).collect()
    pieces = []
    for r in got:
        ids, positions = np.frombuffer(bytes(r["ids"]), "<u2"), np.frombuffer(bytes(r["positions"]), "<u2")
        assert len(ids) == len(positions) == r["n_tokens"] == r["cu_lengths"][-1] <= 256
        for k, (doc, piece, start) in enumerate(zip(r["doc_ids"], r["pieces"], r["starts"])):
            a, b = r["cu_lengths"][k : k + 2]
            assert positions[a:b].tolist() == list(range(b - a))
            pieces.append((str(doc), piece, start, tuple(ids[a:b].tolist())))
    want = [(str(d), k, at, tuple(x[at : at + 256])) for (d, _), x in zip(rows, whole_ids([t for _, t in rows])) for k, at in enumerate(range(0, len(x), 256))]
    assert sorted(pieces) == sorted(want)
    assert token_output.matrix(got, 256).shape == (len(got), 256)


def test_ids_as_wide_as_they_must_be(spark):
    rows = frame(spark, [(1, "a b c"), (2, None)])
    for end_id, width in ((1, 2), (70_000, 4)):
        got = sorted(token_output.packed_tokens(rows, end_id=end_id).collect(), key=lambda r: r["doc_ids"])
        assert all(len(r["ids"]) == len(r["positions"]) == width * r["n_tokens"] for r in got)
        assert (token_output.matrix(got, 16) == end_id).sum() == 2


def test_segment_tree_against_scan():
    r = random.Random(9)
    for _ in range(50):
        capacity = r.choice((10, 31, 64))
        lengths = [r.randint(1, capacity) for _ in range(60)]
        want: list[int] = []
        for n in sorted(lengths, reverse=True):
            fit = [x for x in want if x >= n]
            if fit:
                want.remove(min(fit))
                want.append(min(fit) - n)
            else:
                want.append(capacity - n)
        rows = token_output.best_fit_decreasing(lengths, capacity)
        assert sorted(capacity - sum(lengths[i] for i in row) for row in rows) == sorted(want)


# classifiers


def auc(score, label):
    pos, neg = np.sort(score[label == 1]), np.sort(score[label == 0])
    return (np.searchsorted(neg, pos, "left").sum() + np.searchsorted(neg, pos, "right").sum()) / 2 / len(pos) / len(neg)


@pytest.fixture(scope="module")
def larger(spark):
    d = "/root/testdata/sf0.1"
    return spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")


@pytest.mark.parametrize("name,run,target,least", [("quality", quality.quality, "quality", 0.98), ("toxicity", toxicity.toxicity, "toxic", 0.95)])
def test_held_out_accuracy(larger, name, run, target, least):
    docs, labels = larger
    got = run(docs, labels).join(labels, "doc_id").where("held_out").select("score", "predicted", target).toPandas()
    assert auc(got.score.values, got[target].values) > least
    assert (got.predicted == got[target]).mean() > 0.97


def test_classifiers_on_odd_rows(spark, larger):
    docs, labels = larger
    labels = labels.union(spark.createDataFrame([(None, 1, 1), (3, None, None), (0, 1, 0)], labels.schema))
    some = docs.select("doc_id", "text").limit(500).union(frame(spark, ODD).select("doc_id", "text"))
    for run in (quality.quality, toxicity.toxicity):
        got = run(some, labels).collect()
        assert len(got) == 500 + len(ODD) and all(0 <= r["score"] <= 1 and r["held_out"] is not None for r in got)


def test_network_scores_like_its_definition():
    network, r = quality.Network(), np.random.default_rng(1)
    network.p["output"] = r.normal(size=2 * quality.FILTERS)
    texts = [b"", b"short", bytes(r.integers(1, 256, 1000, np.uint8)), None, b"y" * 128]
    tables = network.byte_tables()
    for text, score in zip(texts, quality.Scorer(network)(texts)):
        n = -(-(len(text or b"") + quality.WIDTH - 1) // quality.CHUNK)
        data = (text or b"").ljust(n * quality.CHUNK + quality.WIDTH - 1, b"\0")
        place = np.array([sum(tables[k][data[i + k]] for k in range(quality.WIDTH)) for i in range(n * quality.CHUNK)])
        place[1 - quality.WIDTH :] = -1e30
        top = np.maximum(place.reshape(n, quality.CHUNK, -1).max(axis=1) + network.p["bias"], 0)
        x = np.concatenate([top.mean(axis=0), top.max(axis=0)]) @ network.p["output"]
        assert abs(score - 1 / (1 + np.exp(-x))) < 1e-4


def test_segments_against_brute_force():
    """Maximal segments, found by their definition: take the best segment, then look left and right of it."""

    def best(scores, lo, hi):
        out = None
        for a in range(lo, hi):
            for b in range(a + 1, hi + 1):
                s = sum(scores[a:b])
                if s > 0 and (out is None or s > out[0] or (s == out[0] and b - a < out[2] - out[1])):
                    out = (s, a, b)
        return out

    def maximal(scores, lo, hi):
        found = best(scores, lo, hi)
        return [] if found is None else [*maximal(scores, lo, found[1]), (found[1], found[2]), *maximal(scores, found[2], hi)]

    r = random.Random(4)
    for _ in range(200):
        scores = [r.uniform(-1, 1) for _ in range(r.randint(0, 24))]
        assert [(a, b) for a, b, _ in toxicity.segments(np.array(scores))] == maximal(scores, 0, len(scores))


# URLs and quotations


def test_url_filter_against_scan(spark, sf):
    import datetime as dt

    pages = spark.read.parquet(f"{sf}/pages.parquet")
    captures, entries = url_filter.page_captures(pages), url_filter.page_list(pages)
    day = dt.date(2023, 5, 1)
    more = [(-1, None, day), (-2, "no url", day), (-3, "https://u@Sub.EXAMPLE.org.:80/a/b", day), (-4, "http://x.y", None), (-5, "http://one.example.org/p?q", day)]
    captures = captures.union(spark.createDataFrame(more, captures.schema))
    history = [("example.org", "block", "add", dt.date(2023, 1, k)) for k in range(1, 20, 2)] + [("example.org", "block", "remove", dt.date(2023, 4, 30)), ("example.org", "block", "add", day), ("sub.example.org/a", "allow", "add", day), (None, "block", "add", day), ("x.y", None, "remove", day)]
    entries = entries.union(spark.createDataFrame(history + history[:3], "pattern string, verdict string, action string, at date"))
    listed = {(r["pattern"].lower(), r["verdict"], r["action"], r["at"]) for r in entries.collect() if r["pattern"]}

    def judge(url, fetched):
        m = re.match(r"[A-Za-z][\w+.\-]*://(?:[^/?#@]*@)?([^/?#:]+)[^/?#]*(?:/([^/?#]+))?", url or "")
        if not m or fetched is None:
            return "keep"
        host = m[1].lower().rstrip(".")
        labels = host.split(".")
        best = None
        for pattern in {".".join(labels[i:]) for i in range(len(labels))} | ({f"{host}/{m[2]}"} if m[2] else set()):
            past = sorted((at, action, verdict or "") for p, verdict, action, at in listed if p == pattern and at <= fetched)
            if past and past[-1][1] == "add":
                best = min(best or (1,), (-len(pattern), past[-1][2]))
        return best[1] if best else "keep"

    got = url_filter.filter_urls(captures, entries).collect()
    assert len(got) == captures.count()
    assert [r["verdict"] for r in got] == [judge(r["url"], r["fetched"]) for r in got]
    assert {"keep", "block", "allow"} <= {r["verdict"] for r in got}


def test_url_filter_within_a_day(spark):
    import datetime as dt

    at = lambda h: dt.datetime(2023, 5, 1, h)
    captures = [(1, "http://x.org/a", at(10), "v"), (2, "http://x.org/a", at(15), "v"), (3, "http://x.org/" + "a" * 100_000, at(16), "v"), (4, None, None, "v"), (5, "http://y.org", at(9), "v")]
    entries = [("x.org", "block", "add", at(8)), ("x.org", "block", "remove", at(15)), ("x.org", "allow", "add", at(16)), ("y.org", "block", "add", at(9)), ("y.org", "block", "add", at(9))]
    got = url_filter.filter_urls(spark.createDataFrame(captures, "page_id long, url string, fetched timestamp, Verdict string"), spark.createDataFrame(entries, "pattern string, verdict string, action string, at timestamp"))
    assert got.columns == ["page_id", "url", "fetched", "verdict", "pattern", "since"]
    assert [(r["verdict"], r["since"]) for r in got.orderBy("page_id").collect()] == [("block", at(8)), ("keep", None), ("allow", at(16)), ("keep", None), ("block", at(9))]
    none = url_filter.filter_urls(spark.createDataFrame([], "page_id long, url string, fetched date"), spark.createDataFrame(entries, "pattern string, verdict string, action string, at timestamp"))
    assert none.count() == 0
    days = spark.createDataFrame([(1, "http://x.org/a", dt.date(2023, 5, 2))], "page_id long, url string, fetched date")
    assert [r["verdict"] for r in url_filter.filter_urls(days, spark.createDataFrame([], "pattern string, verdict string, action string, at date")).collect()] == ["keep"]


def test_url_filter_with_a_hot_domain(spark, monkeypatch):
    import datetime as dt

    monkeypatch.setattr(url_filter, "HOT", 4)
    day = dt.date(2023, 5, 1)
    captures = [(i, f"http://h{i}.{'a' if i % 3 else 'b'}.com/p", day) for i in range(600)]
    entries = [("com", "block", "add", day), ("b.com", "allow", "add", day), ("h5.a.com", "allow", "add", day)]
    got = url_filter.filter_urls(spark.createDataFrame(captures, "page_id long, url string, fetched date"), spark.createDataFrame(entries, "pattern string, verdict string, action string, at date"))
    assert {r["page_id"]: r["pattern"] for r in got.collect()} == {i: "h5.a.com" if i == 5 else "com" if i % 3 else "b.com" for i in range(600)}


def test_url_filter_on_deep_hosts(spark):
    import datetime as dt

    day = dt.date(2023, 5, 1)
    deep = ".".join(f"l{i}" for i in range(12))
    above = deep.split(".", 1)[1]
    captures = [(1, f"http://{deep}/a", day), (2, f"http://{above}/a", day), (3, f"http://x.{above}.org/a", day), (4, f"http://{'s.' * 120}spam.example/b", day)]
    entries = [(above, "block", "add", day), (f"{'s.' * 100}spam.example", "block", "add", day)]
    got = url_filter.filter_urls(spark.createDataFrame(captures, "page_id long, url string, fetched date"), spark.createDataFrame(entries, "pattern string, verdict string, action string, at date"))
    assert sorted((r["page_id"], r["verdict"], r["pattern"]) for r in got.collect()) == [(1, "block", above), (2, "block", above), (3, "keep", None), (4, "block", entries[1][0])]


def test_quotation_links(spark):
    rows = [
        (1, 0, "u", "Hello there\nsecond line"), (1, 1, "a", "> hello   THERE\nAn answer"), (1, 2, "u", ">> Hello there\n> An answer\nNo."), (1, 3, "u", "> second line\nTo the first"),
        (1, 4, "a", "> Nobody wrote this\nAlone"), (1, 5, "u", "> > An answer\n> No.\n> No.\nYes"), (2, 0, "u", "Hello there"), (2, 1, "a", None), (2, 2, "u", "> Hello there"), (None, 3, "u", "> x"), (3, None, "u", "y"), (3, 1, None, ""),
    ]
    got = {(r["conv_id"], r["turn"]): r for r in quotation.quotation_links(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).collect()}
    assert len(got) == len(rows)
    assert {k[1]: v["reply_to"] for k, v in got.items() if k[0] == 1} == {0: None, 1: 0, 2: 1, 3: 0, 4: None, 5: 2}
    assert {k[1]: (v["thread"], v["depth"]) for k, v in got.items() if k[0] == 1} == {0: (0, 0), 1: (0, 1), 2: (0, 2), 3: (0, 1), 4: (4, 0), 5: (0, 3)}
    assert [t for _, t in sorted((v["place"], k[1]) for k, v in got.items() if k[0] == 1)] == [0, 1, 3, 2, 5, 4]
    assert got[1, 5]["text"] == "Yes" and got[2, 2]["text"] == "" and got[2, 2]["reply_to"] == 0 and got[1, 5]["deepest"] == 2


def quoted_brute(rows):
    """(conv_id, turn): what it replies to, how many quoted lines are known, and its text; every writer looked at, message by message."""
    parsed = {}
    for c, t, _, text in rows:
        lines, runs = [], []
        for line in (text or "").split("\n"):
            marks = re.match(r"[ \t]*((?:>[ \t]?)+)", line)
            level = marks[1].count(">") if marks else 0
            words = " ".join((line[marks.end() :] if marks else line).lower().split())
            if not runs or runs[-1][0] != level:
                runs.append((level, []))
            lines.append((level, len(runs) - 1, words, line))
            runs[-1][1].extend([words] * bool(words))
        parsed[c, t] = lines, runs
    out = {}
    for (c, t), (lines, runs) in parsed.items():
        before = {u: p for (d, u), p in parsed.items() if d == c and u < t}
        votes, known, gone = {}, 0, set()
        for r, (level, words) in enumerate(runs):
            if not level or not words:
                continue
            whole = [u for u, (_, own) in before.items() if (0, words) in own]
            mine = [k for k, x in enumerate(lines) if x[1] == r]
            if whole:
                known += len(words)
                gone |= set(mine)
                units = [(whole, len(words))]
            else:
                each = {k: [u for u, (own, _) in before.items() if any(x[0] == 0 and x[2] == lines[k][2] for x in own)] for k in mine if lines[k][2]}
                found = {k for k, us in each.items() if us}
                known += len(found)
                gone |= found | {k for k in mine if found and not lines[k][2]}
                units = [(us, 1) for us in each.values()]
            for sources, n in units:
                for u in sources:
                    votes[level, u] = votes.get((level, u), 0) + n
        best = min(votes, key=lambda v: (v[0], -votes[v], -v[1]))[1] if votes else None
        out[c, t] = (best, known, "\n".join(x[3] for k, x in enumerate(lines) if k not in gone))
    return out


def test_every_writer_of_a_line_counts(spark):
    greeting = [(0, 0, "u", "Hi all\nPlan A is best\nBye"), (0, 1, "a", "Good"), (0, 2, "u", "Hi all\nOther\nBye"), (0, 3, "a", "> Hi all\n> Plan A is best\n> Bye\nYes")]
    rng = random.Random(3)
    rows = list(greeting)
    for c in range(1, 9):
        for t in range(40):  # few lines, so that most have many writers
            pick = lambda n: [f"line {min(rng.randrange(1, 4 * c), rng.randrange(1, 30))}" for _ in range(n)]  # noqa: B023, E731
            rows.append((c, t, "u", "\n".join([*(f"> {x}" for x in pick(rng.randrange(5))), *([">"] if rng.random() < 0.2 else []), *(f">> {x}" for x in pick(rng.randrange(3))), *([""] if rng.random() < 0.3 else []), *pick(rng.randrange(6))])))
    got = {(r["conv_id"], r["turn"]): (r["reply_to"], r["n_linked"], r["text"]) for r in quotation.quotation_links(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).collect()}
    assert got[0, 3] == (0, 3, "Yes")
    assert got == quoted_brute(rows)


def test_a_passage_goes_to_who_wrote_it_as_one(spark):
    rows = [(0, 0, "u", "one\ntwo\nthree"), (0, 1, "a", "three\nx\ntwo\ny\none"), (0, 2, "u", "> one\n> two\n> three\nnext"), (0, 3, "a", "> one\n>\n> of no one\n\nend \n"), (0, 4, "u", "\n\nonly\n\n")]
    got = {r["turn"]: (r["reply_to"], r["n_linked"], r["text"]) for r in quotation.quotation_links(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).collect()}
    assert got == {t: x for (_, t), x in quoted_brute(rows).items()}
    assert got[2] == (0, 3, "next") and got[3] == (1, 1, "> of no one\n\nend \n") and got[4] == (None, 0, "\n\nonly\n\n")


def test_quotes_among_odd_rows(spark):
    rows = [(1, 0, "u", "word " * 50_000, "x"), (1, 1, "a", "> " + "word " * 50_000 + "\nyes", "y"), (1, 1, "a", "> yes", "z"), (None, 1, "a", "> yes", None), (1, None, "a", "> yes", None), (1, 2, None, None, None), (2, 0, "u", "", "a")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string, level string").withColumn("hash", F.lit(1)).withColumn("id", F.lit("x")).withColumn("place", F.lit("y"))
    got = sorted(((r["conv_id"], r["turn"], r["text"], r["reply_to"], r["depth"], r["place"]) for r in quotation.quotation_links(df).collect()), key=str)
    assert got == sorted([(1, 0, rows[0][3], None, 0, 1), (1, 1, "yes", 0, 1, 2), (1, 1, "> yes", None, 1, 2), (None, 1, "> yes", None, 0, 1), (1, None, "> yes", None, 0, 1), (1, 2, "", None, 0, 3), (2, 0, "", None, 0, 1)], key=str)


def test_mail_round_trip(spark, sf):
    conversations = spark.read.parquet(f"{sf}/conversations.parquet")
    got = quotation.quotation_links(quotation.as_mail(conversations)).join(conversations.withColumnRenamed("text", "original"), ["conv_id", "turn"])
    strip = lambda c: F.regexp_replace(c, r"^[\s]+|[\s]+$", "")
    assert got.where(strip(F.col("text")) != strip(F.col("original"))).count() == 0
    assert got.where("turn > 0 and reply_to is null and text <> ''").count() == 0
