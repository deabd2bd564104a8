"""Token counts, quality rules, licenses, language identification and personal data against plain versions."""

import hashlib
import re
from collections import Counter

from annoprop import _tokenizer_assets
import pytest
from annoprop.llm import langid, licenses, pii, quality, queries, tokens
from pyspark.sql import functions as F

PATH = _tokenizer_assets.path("word_bpe_49k.json")
ODD = [(1, None), (2, ""), (3, " \n\t "), (4, "x"), (5, "word " * 30000), (6, "a" * 20000), (None, "null id"), (7, "tie"), (7, "tie"), (8, "日本語 🎉 é İ ΑΣ \x1c\x85")]


def rows(df, key="doc_id"):
    return {r[key]: r.asDict() for r in df.collect()}


def test_token_counts_equal_the_library(frame):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(PATH)
    texts = ["", "it's 'S don'T", "<|endoftext|>x<|startoftext|>", "é Å İstanbul ΑΣ", "\x1c\x1d a\x85b", "日本語 🎉", "123 4五 ½", "ﬁ ǅ ŉ ß ẞ", "don’t", "x<|endoftext|", "\0 \x7f", "A  B\n\nc"] + [r[1] for r in ODD if r[1]]
    got = rows(tokens.count_tokens(frame(list(enumerate(texts)), extra=True), PATH))
    for i, (x, e) in enumerate(zip(texts, t.encode_batch(texts, add_special_tokens=False))):
        assert (got[i]["n_tokens"], got[i]["n_bytes"], got[i]["over_limit"]) == (len(e.ids), len(x.encode()), len(e.ids) > 2048)
    assert tokens.count_tokens(frame(ODD), PATH).filter("doc_id = 1 AND n_tokens = 0 AND n_bytes = 0").count() == 1
    assert tokens.count_tokens(frame([]), PATH).count() == 0 and tokens.count_tokens(frame(ODD), PATH).count() == len(ODD)


def test_whole_tokens_are_proven(monkeypatch):
    c = tokens.WordCounter(PATH)
    some = sorted(c.whole)[::500]
    assert all(len(e.ids) == 1 for e in c.tokenizer.encode_batch(some, add_special_tokens=False))
    monkeypatch.setattr(tokens, "CACHE_WORDS", 10)
    text = " ".join(f"word{k}" for k in range(200)).encode()
    assert c.count([text, b"a b", text]) == [len(c.tokenizer.encode(text.decode(), add_special_tokens=False).ids), 2, len(c.tokenizer.encode(text.decode(), add_special_tokens=False).ids)]


def plain_quality(t):
    t = t or ""
    w = re.findall("[^\x20\x09-\x0d]+", t)
    wins = Counter(tuple(w[k : k + 3]) for k in range(len(w) - 2))
    hit = {p for k in range(len(w) - 2) if wins[tuple(w[k : k + 3])] > 1 for p in (k, k + 1, k + 2)}
    seen, dup = set(), 0
    for line in t.split("\n"):
        if re.search("[^\x20\x09-\x0d]", line):
            dup += line in seen
            seen.add(line)
    return len(w), sum(map(len, w)), sum(t.count(x) for x in "#*$%&|<>"), dup, len(hit)


def test_quality_measures_and_policies(frame):
    docs = [*ODD[:-4], (20, "a b c a b c a b c"), (21, "same line\nsame line\n\nsame line\r\n"), (22, "# * é|é <x> \x0b y"), (23, "\n".join(["one two three four five six seven"] * 12))]
    book = quality.ledger(frame(docs, extra=True))
    got = rows(book)
    for i, t in docs:
        assert tuple(got[i][m] for m in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")) == plain_quality(t)
    assert {i for i, r in got.items() if r["failed"] & quality.BIT["few_words"]} == {i for i, t in docs if plain_quality(t)[0] < 50}
    ablated = {r["rule"]: r for r in quality.ablation(book, "corpus-2").collect()}
    for rule in quality.RULES:
        bit = quality.BIT[rule]
        assert ablated[rule]["n_failed"] == sum(r["failed"] & bit > 0 for r in got.values())
        assert ablated[rule]["n_failed_alone"] == sum(r["failed"] == bit for r in got.values())
        assert ablated[rule]["n_kept_without"] == sum(r["failed"] & ~bit == 0 for r in got.values())
    assert quality.ledger(frame([])).count() == 0
    assert quality.repeated([b"a", b"b", b"c"] * 2) == 6 and quality.repeated([b"x"] * 2) == 0


def test_licenses(frame):
    docs = [
        (1, None), (2, ""), (3, "Released under the MIT License."), (4, "mit LICENSE mit-license; GNU General Public License, version 3"),
        (5, "SPDX-License-Identifier: Apache-2.0"), (6, "summit license"), (7, "mit licensé"), (8, "Licensed under the Apache License, Version 2.0. All rights reserved"),
    ]
    got = rows(licenses.scan(frame(docs, extra=True)))
    assert [p["label"] for p in got[4]["phrases"]] == ["mit", "mit", "gpl"] and [p["word"] for p in got[4]["phrases"]] == [0, 2, 5]
    assert got[6]["phrases"] == [] and got[7]["phrases"] == [] and got[1]["n_words"] == 0
    assert {d["label"] for d in got[5]["found"]} == {"apache-2.0"}
    assert {d["label"] for d in got[8]["found"]} == {"apache-2.0", "proprietary"}
    assert [(d["first_word"], d["end_word"]) for d in got[8]["found"]] == [(0, 8), (8, 11)]
    assert len(licenses.rules()) > 200
    assert licenses.scan(frame([])).count() == 0


@pytest.mark.parametrize("name", ["en", "de"])
def test_language(frame, name):
    import random

    rng = random.Random(3)
    parts = {"en": ["the", "ing", "and", "wh", "tion"], "de": ["sch", "ung", "über", "keit", "ein"], "fr": ["eau", "ment", "oi", "é", "que"]}
    text = lambda k: " ".join("".join(rng.choice(parts[k]) for _ in range(3)) for _ in range(30))
    docs = [(i, text(k), k) for i, k in enumerate(list(parts) * 40)] + [(900, None, "en"), (901, "12 34 !!", "en"), (902, "", None), (903, text(name), None), (None, text(name), "de")]
    got = langid.identify(frame(docs, extra=True), queries.held_out(F.col("doc_id"))).collect()
    by = {r["doc_id"]: r for r in got}
    assert len(got) == len(docs) and all(by[i]["lang_pred"] == k for i, _, k in docs[:120])
    assert by[900]["lang_pred"] == by[901]["lang_pred"] == by[902]["lang_pred"] == "und" and by[903]["lang_pred"] == name
    assert all(0 <= r["score"] <= 1 for r in got)
    assert {r["lang_pred"] for r in langid.identify(frame([(1, "abc"), (2, None)]), queries.held_out(F.col("doc_id"))).collect()} == {"und"}
    kept = langid.keep_identified(frame(docs, extra=True))
    assert kept.count() == len(docs) - 3 and kept.columns == frame(docs, extra=True).columns
    assert langid.keep_identified(frame([])).count() == 0 and langid.keep_identified(frame([(1, "abc")])).count() == 1


def test_held_out_rows_teach_nothing(frame):
    docs = [(i, "aaa bbb", "xx") for i in range(40)]
    held = {r["doc_id"] for r in frame(docs).filter(queries.held_out(F.col("doc_id"))).collect()}
    lied = [(i, "zzz qqq" if i in held else t, "yy" if i in held else k) for i, t, k in docs]
    assert held and {r["lang_pred"] for r in langid.identify(frame(lied), queries.held_out(F.col("doc_id"))).collect()} == {"xx"}


BASE = [("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), ("card", r"[0-9]([\x20-]?[0-9])+"), ("phone", r"\+[0-9][\x20().0-9-]+[0-9]")]


def right(kind, m):
    d = re.sub("[^0-9]", "", m)
    if kind == "ip":
        return all(int(x) <= 255 for x in m.split("."))
    if kind == "card":
        return 14 <= len(d) <= 19 and sum((v - 9 if v > 9 else v) for v in (int(c) * (1 + j % 2) for j, c in enumerate(reversed(d)))) % 10 == 0
    return kind == "email" or 10 <= len(d) <= 15


def base_spans(t):
    return sorted((m.start(), q, m.end(), k) for q, (k, p) in enumerate(BASE) for m in re.finditer(p, t or "") if right(k, m.group()))


TEXTS = [
    None, "", "a@b.c%d@e.f", "x@y..z", "a@b.c.", "a@b@c.d, q.w+e-r@t-y.u.i..o@p.q", "1.2.3.4.5.6.7.8 256.1.1.1 001.002.003.0255 1.2.3", "é🎉 4111 1111 1111 1111 and 4111-1111-1111-1112",
    "4111111111111111 4111 1111 1111 1111 5500005555555559", "+1 (743) 555-3824 +12 +1 2345678901234567 +49 30 1234567.", "12345678901234567890", "1 2 3 4 5 6 7 8 9 0 1 2 3 4", "+1+2 3 4 5 6 7 8 9 0 1 2",
    "a" * 30000 + "@x.y", "@." * 5000, "a." * 5000 + "@b" + ".c" * 20000, "9" * 30000, "1 " * 20000, "1." * 20000, "+1" + " " * 20000 + "x", "0.0.0.0" * 500, "me@x.io " * 1500,
]


def test_personal_data(frame):
    docs = list(enumerate(TEXTS))
    got = rows(pii.scan(frame(docs, extra=True)))
    for i, t in docs:
        assert [(s["start"], s["kind_no"], s["end"], s["kind"]) for s in got[i]["found"] if s["kind"] in pii.BASE] == base_spans(t), (i, (t or "")[:60])
    assert pii.scan(frame([])).count() == 0 and pii.scan(frame(ODD)).count() == len(ODD)


def test_added_kinds_and_context(frame):
    docs = [(1, "IBAN DE89 3704 0044 0532 0130 00 end"), (2, "DE88 3704 0044 0532 0130 00"), (3, "my ssn 123-45-6789"), (4, "code 123-45-6789"), (5, "call +1 743 555 3824"), (6, "x +1 743 555 3824")]
    got = rows(pii.scan(frame(docs)))
    assert [s["kind"] for s in got[1]["found"]] == ["iban"] and not [s for s in got[2]["found"] if s["kind"] == "iban"]
    assert [s["kind"] for s in got[3]["found"]] == ["ssn"] and got[4]["found"] == []
    assert got[5]["found"][0]["score"] > got[6]["found"][0]["score"]


def test_personal_data_digest(spark, sf):
    got = rows(queries.op3_pii(spark, sf))
    for r in spark.read.parquet(f"{sf}/documents.parquet").collect():
        text = ",".join(f"{k}:{a}:{b}" for a, _, b, k in base_spans(r["text"]))
        assert got[r["doc_id"]]["base_sha256"] == hashlib.sha256(text.encode()).hexdigest()


BAD = [
    ("long_word", "x" * 1200 + " word" * 60), ("digits", "12345678 ab " * 60), ("capitals", "SHOUTING LOUD " * 60), ("bullets", "- item one two\n" * 20 + "* more words here\n" * 20),
    ("ellipses", "and so on ...\nwords go on\u2026\n" * 20), ("open_lines", "no end here\n" * 30), ("few_distinct", "same words " * 600), ("links", "see http://a.b word " * 40),
    ("braces", "{ a } { b } " * 40), ("control", "\x01\x02ab " * 60),
]


def test_every_rule_of_the_ledger(frame, tmp_path):
    docs = [(i, t) for i, (_, t) in enumerate(BAD)] + [(50, ". ".join(f"Word{k} stands{k} with number{k} alone" for k in range(40)) + ".")]
    book = quality.stored(frame(docs, extra=True), f"{tmp_path}/ledger")
    got = rows(book)
    for i, (rule, _) in enumerate(BAD):
        assert got[i]["failed"] & quality.BIT[rule], rule
    assert got[50]["failed"] == 0 and {r["thresholds"] for r in got.values()} == {"thresholds-1"}


def test_versions_of_thresholds_read_no_text(frame, monkeypatch):
    docs = [(1, ". ".join(f"Word{k} stands{k} with number{k}" for k in range(18)) + "."), (2, "word " * 200)]
    book = quality.stored(frame(docs))
    assert [r["failed"] & quality.BIT["few_words"] for r in book.orderBy("doc_id").collect()] == [0, 0]
    strict = quality.judged(book, "strict-1").withColumn("kept", quality.passes("strict-1"))
    assert rows(strict)[1]["failed"] & quality.BIT["few_words"] and not rows(strict)[1]["kept"] and rows(strict)[1]["thresholds"] == "thresholds-2"
    assert quality.judged(book, "corpus-2") is book
    assert {r["rule"]: r["n_failed"] for r in quality.ablation(book, "strict-1").collect()}["few_words"] == 1


def plain_licenses(text):
    low = (text or "").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"))
    w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low)
    phrases = {"mit": ["mit", "license"], "apache": ["apache", "license"], "gpl": ["general", "public", "license"]}
    return len(w), sorted((k, label) for label, p in phrases.items() for k in range(len(w)) if w[k : k + len(p)] == p)


def test_license_places_against_brute_force(spark, frame, sf):
    import random

    rng = random.Random(11)
    parts = ["MIT", "license", "License", "apache", "General", "PUBLIC", "the", "gnu", "\u00e9", "version", "2", "license.", "-", "mitlicense", "\n"]
    docs = [(i, rng.choice([" ", "-", "_ "]).join(rng.choice(parts) for _ in range(rng.randrange(40)))) for i in range(400)]
    docs += [(1000 + r["doc_id"], r["text"]) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    docs += [(9000, "mit license. " * 3000), (9001, None), (9002, "")]
    for i, r in rows(licenses.scan(frame(docs, extra=True))).items():
        assert (r["n_words"], [(p["word"], p["label"]) for p in r["phrases"]]) == plain_licenses(dict(docs)[i]), i


def standing_one_by_one(found):
    taken = []
    for start, end, priority, order in sorted(found, key=lambda f: (-f[2], f[0] - f[1], f[0], f[3])):
        if not any(a <= start and end <= b for a, b, *_ in taken):
            taken.append((start, end, priority, order))
    return sorted(taken)


def test_suppression_against_brute_force():
    import random

    import numpy as np

    rng = random.Random(12)
    for _ in range(200):
        found = [(a := rng.randrange(20), a + 1 + rng.randrange(8), rng.randrange(3), k) for k in range(rng.randrange(1, 25))]
        start, end, priority, order = np.array(found).T
        kept = licenses.standing(start, end, priority, order)
        assert sorted(f for f, k in zip(found, kept) if k) == standing_one_by_one(found)


def test_many_detections_take_little_time():
    import time

    begun = time.process_time()
    n, phrases, found = licenses.scan_text(b"licensed under the mit license. all rights reserved. " * 20000)
    assert time.process_time() - begun < 2 and len(found) == 40000 and len(phrases) == 20000


def test_signatures_meet_their_own_words():
    for label, sentence in licenses.SENTENCES:
        plain = re.sub(r"\.\{[^}]*\}", "someone", re.sub(r"\(\?:([^)|]*)[^)]*\)\??", r"\1", sentence))
        _, _, found = licenses.scan_text(" ".join(plain.split()).title().encode())
        assert label in {f[2] for f in found}, sentence


def plain_bayes(train, texts):
    """Counting n-grams with dictionaries, by the same hashing of single n-grams."""
    import math
    from collections import defaultdict

    import numpy as np

    def bins(t):
        grams = langid.text_grams([t.encode()])[0]
        return Counter(int(g) for g in grams if g < 1 << langid.BITS)

    counts, n = defaultdict(Counter), Counter()
    for t, k in train:
        counts[k].update(bins(t))
        n[k] += 1
    out = []
    for t in texts:
        logs = {}
        for k in sorted(n):
            total = sum(counts[k].values()) + 0.5 * (1 << langid.BITS)
            logs[k] = math.log(n[k] / sum(n.values())) + sum(c * math.log((counts[k][b] + 0.5) / total) for b, c in bins(t).items())
        best = max(sorted(logs), key=lambda k: logs[k])
        out.append((best, 1 / sum(np.exp(x - logs[best]) for x in logs.values())))
    return out


def test_language_against_plain_bayes(spark, frame, sf, monkeypatch):
    docs = [(r["doc_id"], r["text"], r["lang"]) for r in spark.read.parquet(f"{sf}/documents.parquet").collect() if r["text"]][:150]
    df = frame(docs)
    held = {r["doc_id"] for r in df.filter(queries.held_out(F.col("doc_id"))).collect()}
    got = rows(langid.identify(df, queries.held_out(F.col("doc_id"))))
    want = plain_bayes([(t, k) for i, t, k in docs if i not in held and k is not None], [t for _, t, _ in docs])
    for (i, t, _), (label, sure) in zip(docs, want):
        if any(c.isalpha() for c in t):
            assert got[i]["lang_pred"] == label and abs(got[i]["score"] - sure) < 1e-6
    # held-out accuracy on whole documents
    told = [(got[i]["lang_pred"], k) for i, t, k in docs if i in held and k is not None]
    assert sum(a == b for a, b in told) >= 0.95 * len(told)


def test_pieces_of_long_texts_add_up():
    import numpy as np

    text = ("Straße, élan 12 words and  more; " * 400).encode()
    whole = langid.bins_of(langid.text_grams([text])[0])
    total = np.zeros(1 << langid.BITS, int)
    for piece in langid.pieces(text, 100):
        at, n = langid.bins_of(langid.text_grams([piece])[0])
        total[at] += n
    assert (np.flatnonzero(total) == whole[0]).all() and (total[whole[0]] == whole[1]).all()
    assert b"".join(langid.pieces(text, 100)) == text and max(map(len, langid.pieces(text, 100))) <= 200
    run = "é".encode() * 5000
    assert b"".join(langid.pieces(run, 64)) == run and all(p.decode() for p in langid.pieces(run, 64))
    logs = np.random.default_rng(1).normal(size=((1 << langid.BITS) + 1, 3))
    one = langid.score([text * 200], logs)
    assert len(text) * 200 > langid.PIECE_BYTES and one[0].shape == (1,)


def test_secrets_need_context(frame):
    token = "04dbebab91ab85687d33eeaaf9ac699e1188f962"
    docs = [(1, f'token = "{token}" rest'), (2, f"words {token} words"), (3, "AKIA" + "A1B2" * 4), (4, "-----BEGIN RSA PRIVATE KEY-----"), (5, "secret " + "x" * 40), (6, "a1" * 20000 + " token"), (7, "key ghp_" + "a1B2" * 9)]
    got = rows(pii.scan(frame(docs)))
    kinds = {i: [s["kind"] for s in r["found"]] for i, r in got.items()}
    assert kinds[1] == ["secret"] and kinds[2] == [] and kinds[3] == ["key"] and kinds[4] == ["key"] and kinds[5] == [] and kinds[6] == ["secret"] and "key" in kinds[7]
    assert docs[0][1][got[1]["found"][0]["start"] : got[1]["found"][0]["end"]] == token


def test_words_wait_for_one_batch(monkeypatch):
    from tokenizers import Tokenizer

    monkeypatch.setattr(tokens, "CACHE_WORDS", 12)
    t, c = Tokenizer.from_file(PATH), tokens.WordCounter(PATH)
    texts = ["a b c", "don't. it's, 'S!", "d e f g h", "a b", None, "i j k l", " ".join(f"w{k}" for k in range(40)), "x.y! z; Å.", "a b c"]
    assert c.count([None if x is None else x.encode() for x in texts]) == [len(t.encode(x or "", add_special_tokens=False).ids) for x in texts]
