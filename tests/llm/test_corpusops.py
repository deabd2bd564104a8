"""Joins, shards, mixes, archives and the pipeline against brute force."""

import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict

import corpus_pipeline
import pytest
from annoprop.llm import components, decontaminate, langid, mixing, ngram_join, queries, sharding, warc
from pyspark.sql import functions as F

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
LOW = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def words(t):
    return WORD.findall((t or "").translate(LOW))


def hits(text, items):
    w, hit, found = words(text), set(), set()
    for i, t in items:
        x = words(t)
        k = min(10, len(x))
        for a in range(max(1, len(x) - 9)) if k else ():
            for p in range(len(w) - k + 1):
                if w[p : p + k] == x[a : a + k]:
                    hit |= set(range(p, p + k))
                    found.add(str(i))
    return len(w), len(hit), ",".join(sorted(found))


def sentence(rng, n, size=400):
    return " ".join(f"w{rng.randrange(size)}" for _ in range(n))


def test_contamination(spark, frame):
    rng = random.Random(1)
    items = [(1, sentence(rng, 25)), (2, "Short item"), (3, None), (4, "!!"), (10, sentence(rng, 10)), (11, "É the the the the the the the the the the the")]
    items.append((12, items[4][1]))
    docs = [(1, None), (2, ""), (3, items[0][1]), (4, f"x {items[0][1].upper()}, y"), (5, sentence(rng, 300) + " SHORT, item " + items[4][1]), (6, "short items"), (7, "é " + "the " * 40), (8, "É " + "the " * 11), (9, sentence(rng, 5000))]
    docs += [(20, items[4][1]), (20, items[4][1]), (20, "another text"), (None, items[4][1])]
    bench = spark.createDataFrame(items, "item_id long, text string").selectExpr("*", "'x' AS word", "'x' AS key")
    # 30: windows meet documents by shuffles
    for block in (decontaminate.BLOCK_WORDS, 30):
        got = decontaminate.decontaminate(frame(docs, extra=True), bench, block_words=block).collect()
        assert sorted((str(r["doc_id"]), r["n_words"], r["n_hit"], ",".join(r["item_ids"])) for r in got) == sorted((str(i), *hits(t, items)) for i, t in docs)
    clean = decontaminate.keep_clean(frame(docs, extra=True), bench)
    assert clean.columns == frame(docs, extra=True).columns
    assert sorted(str(r["doc_id"]) for r in clean.collect()) == sorted(str(i) for i, t in docs if not hits(t, items)[1])
    assert decontaminate.decontaminate(frame([]), bench).count() == 0
    none = decontaminate.decontaminate(frame(docs), bench.limit(0)).collect()
    assert len(none) == len(docs) and not any(r["contaminated"] for r in none)


def test_items_without_id_hit_but_are_not_listed(spark, frame):
    bench = spark.createDataFrame([(None, "one two three"), (7, "four five")], "item_id long, text string")
    got = {r["doc_id"]: r for r in decontaminate.decontaminate(frame([(1, "one two three"), (2, "four five"), (3, "six")]), bench).collect()}
    assert [(got[i]["n_hit"], got[i]["item_ids"], got[i]["contaminated"]) for i in (1, 2, 3)] == [(3, [], True), (2, ["7"], True), (0, [], False)]


def test_word_counts_at_the_ends(frame, spark):
    texts = ["", " ", "a", " a", "a ", " a b ", "..", "É x", "a.b", "x" * 5000]
    got = {r["i"]: r["n"] for r in spark.createDataFrame(list(enumerate(texts)), "i int, t string").select("i", decontaminate.n_words(F.col("t")).alias("n")).collect()}
    assert [got[i] for i in range(len(texts))] == [len(words(t)) for t in texts]


def check_shards(rows, docs, n):
    assert len(rows) == len(docs)
    counts = Counter(r["shard"] for r in rows)
    assert max(counts.values(), default=0) - min((counts.get(i, 0) for i in range(n))) <= 1
    for s in counts:
        assert sorted(r["slot"] for r in rows if r["shard"] == s) == list(range(counts[s]))
    text = lambda r: (r["size"], r["text_crc32"])
    copies, there = Counter(map(text, rows)), Counter((text(r), r["shard"]) for r in rows)
    assert all(r["copies"] == copies[text(r)] and r["apart"] == copies[text(r)] - there[text(r), r["shard"]] for r in rows)
    assert Counter((r["doc_id"], r["size"], r["text_crc32"]) for r in rows) == Counter((i, len((t or "").encode()) + 1, zlib.crc32((t or "").encode())) for i, t in docs)


def test_shards(frame, monkeypatch):
    monkeypatch.setattr(sharding, "PART_ROWS", 7)
    rng = random.Random(2)
    docs = [(i, f"text {rng.randrange(60)}") for i in range(150)] + [(i, "hot") for i in range(200, 290)] + [(i, f"alone {i}") for i in range(300, 500)] + [(600, None), (601, ""), (602, None), (None, "x"), (None, "x")]
    rows = sharding.shard(frame(docs, extra=True), 4).collect()
    check_shards(rows, docs, 4)
    text = {i: t for i, t in docs}
    where = defaultdict(set)
    for r in rows:
        if r["doc_id"] is not None:
            where[text[r["doc_id"]] or ""].add(r["shard"])
    assert len(where["hot"]) <= 2  # 90 copies, about 112 places a shard
    assert sum(len(s) > 1 for t, s in where.items() if t != "hot") <= 4
    check_shards(sharding.shard(frame([(1, "a"), (2, "a")]), 4).collect(), [(1, "a"), (2, "a")], 4)
    assert sharding.shard(frame([])).count() == 0


def test_shards_when_everything_is_equal(frame):
    docs = [(i, "same") for i in range(41)]
    check_shards(sharding.shard(frame(docs), 4).collect(), docs, 4)


@pytest.mark.parametrize("large", [64, 2])
def test_shards_hold_hot_texts_and_pairs_together(frame, monkeypatch, large):
    # 2: the driver places the hot text, rounds place the pairs
    monkeypatch.setattr(sharding, "LARGE", large, raising=False)
    monkeypatch.setattr(sharding, "PART_ROWS", 50)
    docs = [(i, "hot") for i in range(300)] + [(1000 + i, f"pair {i // 2}") for i in range(600)]
    rows = sharding.shard(frame(docs), 8).collect()
    check_shards(rows, docs, 8)
    text, where = dict(docs), defaultdict(set)
    for r in rows:
        where[text[r["doc_id"]]].add(r["shard"])
    assert len(where.pop("hot")) == 3  # 300 copies, about 112 places a shard
    assert sum(len(s) > 1 for s in where.values()) <= 7  # one for each border


def test_rounds_exchange_members_between_full_shards(frame, spark):
    cells = spark.createDataFrame([(g, 0, s, 1) for g in range(200) for s in (g % 4, (g + 1 + g // 4 % 3) % 4)], "h long, crc int, shard int, n long")
    load = sharding.loads(cells, 4)
    assert load == [100] * 4  # all pairs are cut and no place is free
    got = sharding.propagate(cells, load)
    assert sharding.loads(got, 4) == load and got.filter("n = 1").count() < 100
    ended = sharding.settle(got, load)
    assert sharding.loads(ended, 4) == load and ended.filter("n = 1").count() <= 6
    # a ring of three needs no room; two free places let two move out of 2, and so one more from 1 and from 0
    assert sharding.admitted({(0, 1): 5, (1, 2): 4, (2, 0): 3, (2, 3): 9}, [0, 0, 0, 2]) == {(0, 1): 4, (1, 2): 4, (2, 0): 3, (2, 3): 2}


def plain_targets(size):
    names = sorted((s for s in size if s is not None)) + [s for s in size if s is None]
    weight = {s: 1 + k % 3 for k, s in enumerate(names)}
    live, left, out = set(names), sum(size.values()), {}
    while live:
        total = sum(weight[s] for s in live)
        over = {s for s in live if left * weight[s] / total > 3 * size[s]}
        if not over:
            out |= {s: left * weight[s] / total for s in live}
            break
        for s in over:
            out[s] = 3 * size[s]
            left -= 3 * size[s]
        live -= over
    return out


@pytest.mark.parametrize("block", [1, 16, 1024])
def test_mix(frame, block, monkeypatch):
    monkeypatch.setattr(mixing, "SLOTS_PER_SHARD", 8)
    monkeypatch.setattr(mixing, "PART_ROWS", 9)
    rng = random.Random(4)
    docs = [(i, " ".join("x" * (1 + i % 3) for _ in range(rng.randrange(0, 60))), None, rng.choice(["a", "b", "c", None, "tiny", "big", "big", "big"])) for i in range(120)]
    docs += [(200, None, None, "a"), (201, " \n", None, "empty"), (202, "one", None, "z"), (203, "dup dup", None, "a"), (203, "dup dup", None, "a")]
    got = mixing.mix(frame(docs, extra=True), block=block).collect()
    size = Counter()
    for _, t, _, s in docs:
        size[s] += len((t or "").split())
    want, taken = plain_targets(size), Counter()
    assert len(got) == len(docs)
    for r in got:
        assert r["source_size"] == size[r["source"]] and abs(r["target"] - want[r["source"]]) < 1e-6 and r["taken"] <= 3 * r["size"]
        taken[r["source"]] += r["taken"]
    assert all(abs(taken[s] - want[s]) <= 1 for s in size)
    again = mixing.mix(frame(docs).repartition(3), block=block).collect()
    assert sorted((str(r["doc_id"]), r["taken"]) for r in again) == sorted((str(r["doc_id"]), r["taken"]) for r in got)
    rows = mixing.mixed_rows(frame(docs, extra=True), block=block)
    assert rows.columns == frame(docs, extra=True).columns
    assert {r["doc_id"] for r in rows.collect()} == {r["doc_id"] for r in got if r["taken"] > 0}


@pytest.mark.parametrize("block", [16, 64])
def test_mixed_rows_meet_the_targets(spark, frame, block):
    rng = random.Random(9)
    docs = [(i, "  ".join(f"w{i}-{k}" for k in range(rng.randrange(1, 40))), None, rng.choice("abcdef")) for i in range(300)]
    docs += [(900 + i, " ".join(f"long{i}\n{k}" for k in range(4000)), None, s) for i, s in enumerate("ad")]  # two words each time
    docs += [(950, "dup dup dup", None, "b"), (950, "dup dup dup", None, "b"), (None, "no id", None, "a"), (None, "no id", None, "a")]
    given = {(i, s): t for i, t, _, s in docs}
    goal, due = {}, Counter()
    for r in mixing.mix(frame(docs), block=block).collect():
        goal[r["source"]] = r["target"]
        due[r["doc_id"], r["source"]] += r["taken"]
    rows = mixing.mixed_rows(frame(docs, extra=True), block=block).collect()
    of_source, of_doc = Counter(), Counter()
    for r in rows:
        of_source[r["source"]] += len(r["text"].split())
        of_doc[r["doc_id"], r["source"]] += len(r["text"].split())
        assert r["text"] in given[r["doc_id"], r["source"]]
    assert all(abs(of_source[s] - goal[s]) <= 1 for s in goal)
    assert of_doc == +due
    staged = corpus_pipeline.mixture(spark, frame(docs), "").collect()
    assert all(r["n_chars"] == len(r["text"]) for r in staged)


def test_mix_of_nothing(frame):
    assert mixing.mix(frame([])).count() == 0 and mixing.mixed_rows(frame([])).count() == 0
    assert [r["taken"] for r in mixing.mix(frame([(1, None), (2, "")])).collect()] == [0, 0]


def shingles(t, k):
    w = (t or "").encode().lower().split()
    return frozenset(tuple(w[i : i + k]) for i in range(len(w) - k + 1)) if len(w) >= k else frozenset([tuple(w)] if w else [])


def plain_components(docs, k, percent):
    sets = [(i, shingles(t, k)) for i, t in docs]
    root = list(range(len(docs)))

    def find(a):
        while root[a] != a:
            a = root[a]
        return a

    for a in range(len(docs)):
        for b in range(a):
            x, y = sets[a][1], sets[b][1]
            if x and y and 100 * len(x & y) >= percent * len(x | y):
                root[find(a)] = find(b)
    least = defaultdict(list)
    for a, (i, _) in enumerate(sets):
        least[find(a)].append(i)
    return [(i, len(s), min((x for x in least[find(a)] if x is not None), default=None)) for a, (i, s) in enumerate(sets)]


def near(rng, text, edits):
    w = text.split()
    for _ in range(edits):
        w[rng.randrange(len(w))] = f"e{rng.randrange(10**6)}"
    return " ".join(w)


@pytest.mark.parametrize(("k", "percent"), [(4, 85), (5, 80)])
def test_jaccard_components(frame, k, percent, monkeypatch):
    monkeypatch.setattr(ngram_join, "LIST_ROWS", 10)
    rng = random.Random(5)
    common = sentence(rng, 30, 5000)
    docs = []
    for g in range(4):
        seed = sentence(rng, 150, 5000)
        docs += [(len(docs) + j, near(rng, seed, j % 6)) for j in range(25)]
    docs += [(len(docs) + j, common + " " + sentence(rng, 60, 5000)) for j in range(20)]
    docs += [(500 + j, t) for j, t in enumerate([None, "", " \n", "One two", "one  TWO", "three", "a b c d", "a b c d e", "y " * 5000, "Y " * 5001])]
    docs += [(600, "One two"), (600, "One two"), (None, "one two"), (None, "lonely words here"), (700, sentence(rng, 20000, 10**6))]
    got = ngram_join.link(frame(docs, extra=True), width=k, percent=percent).collect()
    order = lambda x: tuple(map(str, x))
    assert sorted(((r["doc_id"], r["n_shingles"], r["component_id"]) for r in got), key=order) == sorted(plain_components(docs, k, percent), key=order)


def test_one_of_each_component_stays(frame):
    rng = random.Random(6)
    seed = sentence(rng, 200, 5000)
    docs = [(5, seed), (3, near(rng, seed, 2)), (3, near(rng, seed, 1)), (9, None), (9, None), (1, "alone"), (1, "alone"), (None, "no id"), (None, "no id either")]
    kept = ngram_join.keep_one(frame(docs, extra=True))
    assert kept.columns == frame(docs, extra=True).columns
    assert sorted(str(r["doc_id"]) for r in kept.collect()) == sorted(["3", "9", "9", "1", "None", "None"])
    assert ngram_join.link(frame([])).count() == 0 and ngram_join.keep_one(frame([(1, None)])).count() == 1


def test_hashes_of_long_buffers_are_cut_between_words():
    text = ("some Words go here " * 3000).encode()
    whole = ngram_join.word_hashes(text)[0]
    parts = [ngram_join.word_hashes(p)[0] for _, p in ngram_join._segments(text, 1000)]
    assert sum(map(len, parts)) == len(whole) and (whole == __import__("numpy").concatenate(parts)).all()


def test_components(spark):
    rng = random.Random(8)
    edges = [(rng.randrange(60), rng.randrange(60)) for _ in range(45)] + [(100 + i, 101 + i) for i in range(30)] + [(7, 7), (None, 3), (4, None)]
    root = {}

    def find(a):
        root.setdefault(a, a)
        while root[a] != a:
            a = root[a]
        return a

    for a, b in edges:
        if a != b and None not in (a, b):
            x, y = sorted((find(a), find(b)))
            root[y] = x
    got = {r["node"]: r["root"] for r in components.components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == {n: find(n) for n in root}


def test_archives(spark):
    big = "<p>" + "é" * 600 + "</p>"
    pages = [(1, "http://b.example.com/x?b=2&a=1", big), (2, "https://www.a.example.com/", "small"), (3, None, None), (4, "not a url\r\nX: y", big), (5, "http://a.example.com", "small"), (6, "http://[bad", big + "\r\n\r\nWARC/1.1"), (9, "http://b.example.com/x", big), (10, "http://a.example.com/Z", "")]
    df = spark.createDataFrame(pages, "page_id long, url string, html string").repartition(3).selectExpr("*", "'x' AS digest", "'x' AS keeper", "'x' AS archive")
    got = warc.archive(df).collect()
    want = {}
    for i, _, h in pages:
        b = (h or "").encode()
        last = max(j for j, _, x in pages if (x or "") == (h or ""))
        seen = len(b) >= 1000 and last != i
        want[i] = (len(b), hashlib.sha1(b).hexdigest(), "revisit" if seen else "response", last if seen else None)
    assert {r["page_id"]: (r["payload_bytes"], r["payload_digest"], r["record_type"], r["refers_to"]) for r in got} == want
    keys = [(r["url_key"], r["stamp"], r["page_id"]) for r in got]
    assert keys == sorted(keys) and "com,example,a)/" in {k[0] for k in keys} and "com,example,b)/x?a=1&b=2" in {k[0] for k in keys}
    assert warc.archive(df.limit(0)).count() == 0


def test_archives_of_null_and_repeated_ids(spark):
    big, other = "b" * 1200, "o" * 1300
    pages = [(None, "http://a.example.com/1", big), (None, None, None), (3, "http://a.example.com/2", big), (3, "http://a.example.com/2", big), (3, "http://a.example.com/3", "x"), (None, "http://a.example.com/4", other), (2, "http://a.example.com/2", big)]
    df = spark.createDataFrame(pages, "page_id long, url string, html string").selectExpr("*", "'x' AS run", "'x' AS lo")
    got = warc.archive(df).collect()
    found = Counter((r["page_id"], r["payload_bytes"], r["record_type"], r["refers_to"]) for r in got)
    assert found == Counter({(None, 1200, "revisit", 3): 1, (None, 0, "response", None): 1, (3, 1200, "response", None): 2, (3, 1, "response", None): 1, (None, 1300, "response", None): 1, (2, 1200, "revisit", 3): 1})


def test_archives_go_to_a_folder(spark, tmp_path):
    pages = spark.createDataFrame([(1, "http://a.example.com", "x"), (2, "http://b.example.com", "y")], "page_id long, url string, html string")
    assert warc.archive(pages, folder=f"file://{tmp_path}/own").count() == 2
    names = list((tmp_path / "own" / "archives").glob("*.warc.gz"))
    assert names
    import gzip

    text = b"".join(gzip.decompress(n.read_bytes()) for n in names)
    ids = re.findall(rb"WARC-Record-ID: (\S+)", text)
    assert len(set(ids)) == 2 and text.count(b"WARC/1.1") == 2


def test_merge_in_passes(spark, monkeypatch):
    monkeypatch.setattr(warc, "FAN_IN", 3)
    monkeypatch.setattr(warc, "RUN_ROWS", 7)
    monkeypatch.setattr(warc, "RANGE_ROWS", 40)
    monkeypatch.setattr(warc, "PIECE_ROWS", 25)
    monkeypatch.setattr(warc, "MARK_ROWS", 2)
    monkeypatch.setattr(warc, "ARCHIVE_BYTES", 3000)
    pages = spark.range(300).selectExpr("id AS page_id", "concat('http://h', id % 3, '.example.com/', hash(id)) AS url", "repeat('x', CAST(id % 50 AS INT) * 40) AS html")
    got = warc.archive(pages.repartition(4)).collect()
    keys = [(r["url_key"], r["stamp"], r["page_id"]) for r in got]
    assert len(got) == 300 and keys == sorted(keys) and len({r["page_id"] for r in got}) == 300


def test_merge_work_is_cut_by_key():
    pieces = [(("b", 1), ("d", 1), "one"), (("d", 2), ("f", 9), "two"), (("a", 0), ("z", 0), "three")]
    assert warc.overlapping(pieces, ("d", 2), ("e", 0)) == ["two", "three"] and warc.overlapping(pieces, None, ("b", 1)) == ["three"] and warc.overlapping(pieces, ("d", 1), None) == ["one", "two", "three"]


def test_loser_tree():
    rng = random.Random(9)
    for k in range(8):
        runs = [sorted(rng.randrange(50) for _ in range(rng.randrange(6))) for _ in range(k)]
        tree = warc.LoserTree([iter([{"x": v} for v in r]) for r in runs], key=lambda r: (r["x"],))
        assert [r["x"] for r in tree] == sorted(v for r in runs for v in r)


def test_pipeline_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(200)
    items = [(r["item_id"], r["text"]) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    stage = dict(corpus_pipeline.STAGES)
    assert list(stage) == ["language", "near_duplicates", "benchmark", "mixture", "shards"]
    one = stage["language"](spark, docs, sf)
    assert one.columns == docs.columns and one.count() == docs.filter(F.col("text").rlike(r"\p{L}")).count()
    two = stage["near_duplicates"](spark, docs, sf)
    want = plain_components([(r["doc_id"], r["text"]) for r in docs.collect()], 5, 80)
    assert {r["doc_id"] for r in two.collect()} == {c for _, n, c in want if n} | {i for i, n, _ in want if not n} and two.columns == docs.columns
    three = stage["benchmark"](spark, docs, sf)
    assert {r["doc_id"] for r in three.collect()} == {r["doc_id"] for r in docs.collect() if not hits(r["text"], items)[1]}
    four = stage["mixture"](spark, docs, sf)
    assert four.columns == docs.columns and {r["doc_id"] for r in four.collect()} == {r["doc_id"] for r in mixing.mix(docs).filter("taken > 0").collect()}
    check_shards(stage["shards"](spark, docs, sf).collect(), [(r["doc_id"], r["text"]) for r in docs.collect()], 16)


def test_stages_leave_other_columns_alone(spark, frame):
    docs = frame([(1, "one two three four five", "en", "a"), (2, "six seven eight nine ten", "en", "a"), (3, "word " * 12, "fr", None), (4, None, None, "b"), (4, None, None, "b")], extra=True)
    items = spark.createDataFrame([("i", "six seven eight nine ten")], "item_id string, text string")
    for out, ids in (
        (langid.keep_identified(docs, 0.0), {1, 2, 3, 4}),
        (ngram_join.keep_one(docs), {1, 2, 3, 4}),
        (decontaminate.keep_clean(docs, items), {1, 3, 4}),
        (mixing.mixed_rows(docs), {1, 2, 3}),
    ):
        rows = out.collect()
        assert out.columns == docs.columns and {r["doc_id"] for r in rows} == ids and {r["_Mark"] for r in rows} == {"x"}
    check_shards(sharding.shard(docs).collect(), [(r["doc_id"], r["text"]) for r in docs.collect()], 16)


def test_registered():
    numbered = [n for n in queries.QUERIES if n.startswith("op")]
    assert [n.split("_")[0] for n in sorted(numbered, key=lambda n: int(n[2:].split("_")[0]))] == [f"op{k}" for k in range(1, 11)]
    assert set(queries.QUERIES) - set(numbered) == {"quality_ablation"}


def linked_rows(n_groups, size, part):
    """Groups of equal texts that make up that part of all rows; the others stand alone."""
    n = n_groups * size
    return [(i, f"text {i // size}") for i in range(n)] + [(n + i, f"alone {i}") for i in range(int(n / part) - n)]


@pytest.mark.parametrize("part", [0.6, 0.95, 1.0])
def test_small_groups_stay_whole_under_load(frame, part):
    docs = linked_rows(400, 4, part)
    rows = sharding.shard(frame(docs)).collect()
    check_shards(rows, docs, 16)
    cut = {(r["size"], r["text_crc32"]) for r in rows if r["apart"]}
    assert len(cut) <= 16


def test_permutations(spark):
    for n in (1, 2, 3, 7, 10, 64, 990, 2500):
        for seed in (5, 6):
            got = [r["p"] for r in spark.range(n).orderBy("id").select(mixing.permuted(F.col("id"), F.lit(n), F.lit(seed)).alias("p")).collect()]
            assert sorted(got) == list(range(n))
            # no shift, no affine map: neighbours' distances vary
            if n >= 64:
                assert len({(b - a) % n for a, b in zip(got, got[1:])}) > n / 3 and got != sorted(got)


def test_left_over_slots_go_to_shards_after_the_last(spark, monkeypatch):
    monkeypatch.setattr(mixing, "SLOTS_PER_SHARD", 10)
    plan = spark.createDataFrame([("a", 37), ("b", 5), (None, 61), ("c", 0)], "source string, slots long")
    got = mixing.drawn(plan, 3).collect()
    held = defaultdict(list)
    for r in got:
        held[r["source"]] += range(r["first"], r["first"] + r["n"])
    assert {s: sorted(x) for s, x in held.items()} == {"a": list(range(37)), "b": list(range(5)), None: list(range(61))}
    load = Counter()
    for r in got:
        load[r["shard"]] += r["n"]
    assert max(load.values()) <= 10 and max(load) >= 11  # 103 slots: eleven shards are drawn


@pytest.mark.parametrize("bits", [2, 16])
def test_a_full_sketch_changes_nothing(frame, monkeypatch, bits):
    # with four counters every list looks long at first
    monkeypatch.setattr(ngram_join, "LEAST_BITS", bits)
    monkeypatch.setattr(ngram_join, "MOST_BITS", bits)
    monkeypatch.setattr(ngram_join, "ROW_BITS", min(bits, 16))
    monkeypatch.setattr(ngram_join, "LIST_ROWS", 4)
    rng = random.Random(15)
    docs, common = [], sentence(rng, 30, 5000)
    for g in range(3):
        seed = sentence(rng, 120, 5000)
        docs += [(len(docs) + j, near(rng, seed, j % 5)) for j in range(15)]
    docs += [(len(docs) + j, common + " " + sentence(rng, 25 + j, 5000)) for j in range(20)]
    got = ngram_join.link(frame(docs), width=4, percent=85).collect()
    order = lambda x: tuple(map(str, x))
    assert sorted(((r["doc_id"], r["n_shingles"], r["component_id"]) for r in got), key=order) == sorted(plain_components(docs, 4, 85), key=order)


def test_suffix_filter_never_drops_a_link():
    import numpy as np

    rng = np.random.default_rng(3)
    for _ in range(300):
        a = np.unique(rng.integers(0, 200, rng.integers(1, 80))).astype(np.uint64)
        b = a.copy()
        b = np.unique(np.concatenate((b[rng.random(len(b)) > rng.random() * 0.4], rng.integers(0, 200, rng.integers(0, 12)).astype(np.uint64))))
        apart = len(np.setxor1d(a, b))
        assert all(ngram_join.suffix_difference(a, b, most, d) <= apart for most in (0, 5, 1000) for d in (0, 1, 3, 6))
        for percent in (80, 85):
            common = len(np.intersect1d(a, b))
            want = bool(len(b)) and 100 * common >= percent * (len(a) + len(b) - common)
            assert not len(b) or ngram_join.similar(a, b, percent) == want


def test_size_classes_of_similar_sets_are_neighbours(spark):
    bounds = ngram_join.Bounds(85)
    sizes = spark.range(1, 4000).select(F.col("id").alias("n"), bounds.size_class(F.col("id")).alias("c")).collect()
    of = {r["n"]: r["c"] for r in sizes}
    assert all(abs(of[a] - of[-(-85 * a // 100)]) <= 1 for a in of)


def test_tables_of_operators_go(spark, frame):
    from annoprop import shared
    from annoprop.llm import scratch

    docs = frame([(i, f"some words of text {i % 7} go here and there") for i in range(40)])
    for make in (lambda: sharding.shard(docs), lambda: ngram_join.link(docs), lambda: mixing.mix(docs), lambda: langid.keep_identified(docs)):
        before = shared.standing()
        out = make()
        made = shared.standing() - before
        assert made == scratch.read_by(out) - before
        out.collect()
        scratch.release(out)
        assert not shared.standing() - before


def test_failed_operators_leave_nothing(spark, frame):
    from annoprop import shared
    from annoprop.llm import scratch

    @scratch.tidied
    def failing(docs):
        scratch.cut(docs, "lost")
        raise ValueError("on the way")

    before = shared.standing()
    with pytest.raises(ValueError):
        failing(frame([(1, "a")]))
    assert shared.standing() == before


def test_pipeline_end_to_end(spark, sf, tmp_path):
    """run() on a small table with planted copies, passages and texts without letters, against its stages by brute force."""
    rng = random.Random(21)
    items = [(k, sentence(rng, 14)) for k in range(3)]
    spark.createDataFrame(items, "item_id long, text string").coalesce(1).write.parquet(f"{tmp_path}/benchmark.parquet")
    docs = []
    for i in range(60):
        docs.append((i, " ".join(rng.choice(["the", "and", "word", "thing", "house", "tree"]) + f"{rng.choice('abcdefgh')}{rng.choice('klmnop')}" for _ in range(rng.randrange(30, 90))), "en", rng.choice("abc"), None))
    docs += [(100 + i, docs[i][1], "en", "a", None) for i in range(5)]  # copies
    docs += [(200, docs[7][1] + " " + items[0][1], "en", "b", None), (201, "12 34 -- 56", "en", "b", None), (202, None, None, None, None)]
    spark.createDataFrame(docs, "doc_id long, text string, lang string, source string, n_chars long").coalesce(2).write.parquet(f"{tmp_path}/documents.parquet")
    kept = [(i, t, s) for i, t, _, s, _ in docs if t and any(c.isalpha() for c in t)]
    least = {c for _, n, c in plain_components([(i, t) for i, t, _ in kept], 5, 80) if n}
    kept = [(i, t, s) for i, t, s in kept if i in least and not hits(t, items)[1]]
    assert 200 not in {i for i, _, _ in kept} and not {i for i, _, _ in kept} & set(range(100, 105))
    size = Counter()
    for _, t, s in kept:
        size[s] += len(t.split())
    want = plain_targets(size)
    rows = corpus_pipeline.run(spark, str(tmp_path)).collect()
    texts = {i: t for i, t, _ in kept}
    assert {r["doc_id"] for r in rows} <= set(texts)
    assert len(rows) == len({(r["shard"], r["slot"]) for r in rows}) and max(Counter(r["shard"] for r in rows).values()) - min(Counter(r["shard"] for r in rows).values()) <= 1
    words_out = sum(want.values())
    mixed = corpus_pipeline.mixture(spark, spark.createDataFrame([(i, t, None, s, None) for i, t, s in kept], "doc_id long, text string, lang string, source string, n_chars long"), "").collect()
    assert abs(sum(len(r["text"].split()) for r in mixed) - words_out) <= 3 and Counter((r["doc_id"], len(r["text"]) + 1) for r in mixed) == Counter((r["doc_id"], r["size"]) for r in rows)


def test_small_batches_give_the_setting_back(spark):
    from annoprop.llm import arrow

    before = spark.conf.get(arrow._CONF)
    with arrow.small_batches(spark), arrow.small_batches(spark):
        assert spark.conf.get(arrow._CONF) == f"{arrow.BATCH_BYTES}b"
    assert spark.conf.get(arrow._CONF) == before
    with pytest.raises(ValueError), arrow.small_batches(spark):
        raise ValueError
    assert spark.conf.get(arrow._CONF) == before


def test_every_link_is_found(frame, monkeypatch):
    monkeypatch.setattr(ngram_join, "LIST_ROWS", 5)
    rng = random.Random(33)
    docs = []
    for g in range(3):
        seed = sentence(rng, 100, 5000)
        docs += [(len(docs) + j, near(rng, seed, j % 4)) for j in range(14)]
    docs += [(100, docs[0][1]), (101, docs[0][1].upper()), (102, None), (103, "one two"), (103, "one two"), (104, "alone here")]
    sets = [shingles(t, 4) for _, t in docs]
    linked = lambda x, y: bool(x and y) and 100 * len(x & y) >= 85 * len(x | y)
    got = ngram_join.link_counts(frame(docs, extra=True), width=4, percent=85).collect()
    want = Counter((i, len(s), sum(linked(s, o) for k, o in enumerate(sets) if k != n)) for n, ((i, _), s) in enumerate(zip(docs, sets)))
    assert Counter((r["doc_id"], r["n_shingles"], r["n_links"]) for r in got) == want
    links, members = ngram_join.pairs(frame(docs), width=4, percent=85)
    distinct = list({s for s in sets if s})
    assert links.distinct().count() == links.count() == sum(linked(a, b) for k, a in enumerate(distinct) for b in distinct[:k])
    assert members.count() == len(docs) and members.filter("class_id is null").count() == 1
    assert ngram_join.link_counts(frame([])).count() == 0
