"""Operators that read one document at a time, against brute force."""

import hashlib
import random
import re
import zlib

import pytest
from pyspark.sql import functions as F

from tests.llm.helpers import WORDS, by_id, docs, empty, odd_rows, prose, with_clashes
from urank.llm import decontaminate, html_extract, quality_classifier, quality_rules, secret_scan, tokens

LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


# decontamination


def brute_contamination(text, items, window=10):
    words_of = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").translate(LOWER))
    words, hit, ids = words_of(text), set(), set()
    for item_id, item in items:
        own = words_of(item)
        size = min(window, len(own))
        for k in range(len(own) - size + 1 if size else 0):
            for at in range(len(words) - size + 1):
                if words[at : at + size] == own[k : k + size]:
                    hit.update(range(at, at + size))
                    ids.add("" if item_id is None else str(item_id))
    return len(words), len(hit), len(ids), hashlib.sha256(",".join(sorted(ids)).encode()).hexdigest()


def test_contamination(spark, monkeypatch):
    rnd = random.Random(3)
    items = [(k, " ".join(rnd.choice("a b c d e f".split()) for _ in range(rnd.choice([1, 3, 9, 10, 14, 30])))) for k in range(2, 12)]
    items += [(1, None), (20, ""), (21, "!!"), (None, items[5][1]), (7, prose(7, 12)), (22, items[4][1]), (23, "Straße ÉTÉ 中文 été"), (24, prose(7, 25))]
    rows = [(k, " ".join(rnd.choice("a b c d e f G".split()) for _ in range(80)) + (" " + rnd.choice(items[:10])[1].upper() if k % 3 == 0 else ""), "en", "s", 0) for k in range(100, 130)]
    rows += [r for r in odd_rows() if r[0] not in (7, 9)] + [(200, "So: straße, été 中文 ÉTÉ; Straße été 中文 été", "de", "s", 0), (201, prose(7, 25) + " more", "en", "s", 0), (202, prose(8, 25), "en", "s", 0)]
    bench = spark.createDataFrame(items, "item_id long, text string")
    for piece in (4 << 20, 16):  # pieces as short as a few words give the same
        monkeypatch.setattr(decontaminate, "PIECE_BYTES", piece)
        index = decontaminate.WindowIndex(items)
        for i, text, *_ in rows:
            n, hit, ids = index.scan(text)
            assert (n, hit, len(ids), hashlib.sha256(",".join(sorted(ids)).encode()).hexdigest()) == brute_contamination(text, items), i
    monkeypatch.undo()
    got = decontaminate.contamination(with_clashes(docs(spark, rows)), bench).collect()
    assert len(got) == len(rows)
    for r in got:
        if r["doc_id"] in (200, 201, 202, 105, 1, 2, 3):
            text = next(t for i, t, *_ in rows if i == r["doc_id"])
            assert (r["n_words"], r["n_hit"], r["n_items"], r["items_sha256"]) == brute_contamination(text, items)
            assert r["contaminated"] == (r["n_hit"] > 0)
    df = docs(spark, rows)
    kept = decontaminate.decontaminated(df, bench)
    assert kept.columns == df.columns
    assert sorted(str(r["doc_id"]) for r in kept.collect()) == sorted(str(r["doc_id"]) for r in got if not r["contaminated"])
    # the same in several lists, items of one list cut into parts
    want = sorted(map(str, got))
    for size in (200, 60):
        monkeypatch.setattr(decontaminate, "SHARD_BYTES", size)
        assert len(list(decontaminate.shards(bench, 10))) > 2
        assert sorted(map(str, decontaminate.contamination(with_clashes(df), bench).collect())) == want
    assert sorted(str(r["doc_id"]) for r in decontaminate.decontaminated(with_clashes(df), bench).collect()) == sorted(str(r["doc_id"]) for r in got if not r["contaminated"])
    monkeypatch.undo()
    assert decontaminate.contamination(empty(spark), bench).count() == 0
    assert decontaminate.contamination(df, bench.limit(0)).where("contaminated").count() == 0


# quality rules


def brute_rules(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", text or "")
    lines = [x for x in (text or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    spans = {}
    for k in range(len(words) - 7):
        spans.setdefault(tuple(words[k : k + 8]), []).append(k)
    covered = {k + j for at in spans.values() if len(at) > 1 for k in at for j in range(8)}
    failed = len(words) < 20 or 100 * len(covered) > 30 * len(words)
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text or "")), len(lines) - len(set(lines)), len(covered), failed


def test_quality_rules(spark):
    rnd = random.Random(9)
    rows = odd_rows()
    for k in range(300, 330):
        lines = [" ".join(rnd.choice("a b c d".split()) for _ in range(rnd.randint(0, 12))) for _ in range(rnd.randint(1, 12))]
        rows.append((k, "\n".join(lines + lines[: rnd.randint(0, 3)]) + "#$% <>", "en", "s", 0))
    got = quality_rules.quality_rules(with_clashes(docs(spark, rows)))
    assert got.count() == len(rows)
    found = by_id(got)
    for i, text, *_ in rows:
        r = found[i]
        if i is not None:
            assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"], r["base_failed"]) == brute_rules(text), i
            assert not (r["kept"] and r["base_failed"])
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan
    assert quality_rules.quality_rules(empty(spark)).count() == 0


def test_hot_source_of_junk_does_not_hide_itself(spark):
    rows = [(k, prose(k, 150), "en", f"s{k % 4}", 0) for k in range(200)]
    rnd = random.Random(3)
    junk = [" ".join(rnd.choice(WORDS) + rnd.choice(["", "s", "ed", "er"]) for _ in range(300)) for _ in range(220)]
    rows += [(1000 + k, text, "en", "hot" if k else "s1", 0) for k, text in enumerate(junk)]
    df = docs(spark, rows)
    kept = {r["doc_id"] for r in quality_rules.passed(df).collect()}
    assert kept == set(range(200))
    refs = quality_rules.references(df).collect()
    assert len(refs) == 1 and refs[0]["ref_none_"] > 0.3
    # stored references: verdicts do not depend on what else is judged
    stored = spark.createDataFrame(refs, quality_rules.references(df).schema)
    alone = by_id(quality_rules.quality_rules(docs(spark, rows[-3:] + rows[:3]), stored))
    assert [alone[r[0]]["kept"] for r in rows[-3:] + rows[:3]] == [False] * 3 + [True] * 3
    assert quality_rules.references(empty(spark)).count() == 0


def test_languages_without_a_shipped_list(spark):
    rows = [(k, prose(k, 150), lang, f"s{k % 3}", 0) for lang, first in (("xx", 0), (None, 500), ("", 1000)) for k in range(first, first + 60)]
    junk = " ".join(f"{random.Random(k).choice('bcdfg')}u{k % 37}mp" for k in range(300))
    rows += [(2000, junk, "xx", "s0", 0), (2001, junk, None, "s0", 0), (2002, junk, "", "s0", 0), (2003, junk, "yy", "s0", 0)]
    lists = {r["lang_"]: r["list_"] for r in quality_rules.word_lists(docs(spark, rows)).collect()}
    assert set(lists) == {"1xx", "0", "1", "1yy"} and {"the", "of", "and"} <= set(lists["1xx"]) & set(lists["0"]) & set(lists["1"])
    found = by_id(quality_rules.quality_rules(docs(spark, rows)))
    assert [found[k]["kept"] for k in (2000, 2001, 2002, 2003)] == [False, False, False, True]  # of the last language there is too little
    assert all(found[r[0]]["kept"] for r in rows[:-4])


def test_divergence_rejects_junk_and_keeps_prose(spark):
    rows = [(k, prose(k, 150), "en", "s", 0) for k in range(200)]
    rows += [(1000, " | ".join(prose(1, 1).strip(".") + "zq" for _ in range(1)) + " ".join(f"{k:x}7|" for k in range(300)), "en", "s", 0), (1001, " ".join(w.upper() + "!!" for w in prose(3, 150).split()), "en", "s", 0)]
    rows.append((1002, "Short but fine text of the kind that has few words in it and is kept as it is by the guards of length.", "en", "s", 0))
    found = by_id(quality_rules.quality_rules(docs(spark, rows)))
    assert not found[1000]["kept"] and not found[1001]["kept"] and found[1002]["kept"]
    assert all(found[k]["kept"] or found[k]["base_failed"] for k in range(200))
    kept = quality_rules.passed(docs(spark, rows))
    assert kept.columns == ["doc_id", "text", "lang", "source", "n_chars"] and kept.where("doc_id in (1000, 1001)").count() == 0


def test_js_distance(spark):
    df = spark.createDataFrame([([1, 0], [0, 1]), ([1, 1], [5, 5]), ([0, 0], [1, 1])], "p array<long>, q array<long>")
    assert [r["d"] for r in df.select(quality_rules.js_distance(F.col("p"), F.col("q")).alias("d")).collect()] == [1.0, 0.0, None]


# secrets


def brute_secrets(t):
    t = t or ""
    assign = re.compile(r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.A)
    out = [(m.start(), 0, m.end()) for m in assign.finditer(t) if len(m[2]) >= 12]
    out += [(m.start(), 1, m.end()) for m in re.finditer("AKIA[A-Z0-9]+", t) if len(m[0]) >= 18]
    out += [(m.start(), 2, m.end()) for m in re.finditer("[0-9a-f]+", t) if len(m[0]) >= 16]
    return [("assign access hex".split()[k], a, b) for a, k, b in sorted(out)]


def test_whole_private_keys_are_redacted():
    scanner = secret_scan.Scanner()
    body = "\n".join(["Ab+/" * 16] * 3 + ["Zk9=" ])
    begin, end = "-----BEGIN RSA PRIVATE KEY-----", "-----END RSA PRIVATE KEY-----"
    for inner in (f"\n{body}\n", f"\nProc-Type: 4,ENCRYPTED\nDEK-Info: AES-128-CBC,00\n\n{body}\n", body.replace("\n", "\\n"), ""):
        assert secret_scan.redacted(f"é a {begin}{inner}{end} b", scanner) == "é a [pemkey] b"
    assert secret_scan.redacted(f"a\n{begin}\n{body}\nwords go on", scanner) == "a\n[pemkey]\nwords go on"
    assert secret_scan.redacted(f"a {begin} and words\ngo on", scanner) == "a [pemkey] and words\ngo on"
    assert secret_scan.redacted(f"{begin}\n{body}\n{end}\n{begin}\n{body}\n{end}", scanner) == "[pemkey]\n[pemkey]"


def test_secrets(spark):
    rnd = random.Random(4)
    bits = ["token", "SECRET", "=", ": ", '"', "'", "AKIA", "ABCDEFGH12", "0a1b2c3d", "ffffeeee", "é", "ſ", "K", "api_key", "apikey", " ", "password", "abcdefghijkl", "-", "\n", "passwd", "中"]
    scanner = secret_scan.Scanner()
    for _ in range(1500):
        text = "".join(rnd.choice(bits) for _ in range(rnd.randint(1, 40)))
        assert brute_secrets(text) == [s for s in scanner.spans(text) if s[0] in secret_scan.BASE_KINDS], text
    body = "a1B2c3D4e5F6g7H8i9J0k1L2m3N4o5"
    good, bad = f"ghp_{body}{secret_scan.base62_crc(body.encode()).decode()}", f"npm_{body}000000"
    text = f"é {good} and {bad}\n-----BEGIN RSA PRIVATE KEY-----"
    assert [k for k, *_ in scanner.spans(text)] == ["ghtoken", "pemkey"]
    rows = [*odd_rows(), (50, text, "en", "s", len(text)), (51, 'x token = "24be64439e3e49cf46b2d7c90f3602a3d0b907ff" y', "en", "s", 55)]
    found = by_id(secret_scan.find_secrets(with_clashes(docs(spark, rows))))
    r = found[51]
    want = ",".join(f"{k}:{a}:{b}" for k, a, b in brute_secrets(rows[-1][1]))
    assert (r["n_assign"], r["n_hex"], r["spans"]) == (1, 1, want) and r["base_sha256"] == hashlib.sha256(want.encode()).hexdigest()
    assert found[50]["n_checked"] == 2 and found[1]["spans"] == ""
    clean = by_id(secret_scan.redact(docs(spark, rows)))
    assert "24be" not in clean[51]["text"] and clean[51]["n_chars"] == len(clean[51]["text"])
    assert good not in clean[50]["text"] and bad in clean[50]["text"] and clean[1]["text"] is None
    assert clean[5]["text"] == prose(1) and clean[5]["n_chars"] == 9
    assert secret_scan.find_secrets(empty(spark)).count() == 0


# tokens


def test_token_counts_equal_the_library(spark):
    lib = tokens.PieceCounter(tokens.tokenizer_path("piece_bpe_32k.model")).lib
    rnd = random.Random(6)
    bits = [" ", "  ", "   ", "\n", "a", "the", "hello", ",", "é", "中文", "1", "23", "▁", "<s>", "</s>", "\t", "  b", ".", "😀"]
    rows = [(k, "".join(rnd.choice(bits) for _ in range(rnd.randint(1, 40))), "en", "s", 0) for k in range(400)] + odd_rows()
    got = tokens.token_counts(with_clashes(docs(spark, rows)))
    want = sorted((len((t or "").encode()), len(lib.encode(t or ""))) for _, t, *_ in rows)
    assert sorted((r["n_bytes"], r["n_tokens"]) for r in got.collect()) == want
    assert all(r["over_limit"] == (r["n_tokens"] > 4096) for r in got.collect())
    total = tokens.corpus_tokens(got).head()
    assert total["n_docs"] == len(rows) and total["n_tokens"] == sum(n for _, n in want)
    assert tokens.token_counts(empty(spark)).count() == 0


@pytest.mark.parametrize("size", [tokens.BATCH_BYTES, 7])
def test_word_ids_equal_the_library(monkeypatch, size):
    monkeypatch.setattr(tokens, "TABLE_SIZE", 200)  # the table overflows again and again
    monkeypatch.setattr(tokens.text_pieces, "__defaults__", (size,))
    encoder = tokens.WordEncoder(tokens.tokenizer_path("word_bpe_49k.json"))
    rnd = random.Random(7)
    bits = [" ", "\n", "The", "hello", ",", "...", "é", "é", "中文", "1", "23", "<|endoftext|>", "'s", "don't", "ΑΣ ", "\xa0", "\x1c", "İ", "İ,", "Word,", "word", "$$$", "\x01", "\t", "\r\n", "abc's."]
    texts = ["".join(rnd.choice(bits) for _ in range(rnd.randint(1, 40))) for _ in range(1500)]
    for text, want in zip(texts, encoder._one_by_one(texts), strict=True):
        assert b"".join(encoder.encode(text)) == want, repr(text)


def test_word_ids_of_many_texts(monkeypatch):
    monkeypatch.setattr(tokens, "BATCH_BYTES", 3000)
    encoder = tokens.WordEncoder(tokens.tokenizer_path("word_bpe_49k.json"))
    rnd = random.Random(8)
    texts = [" ".join(rnd.choice(["Some", "river,", "é", "İx", "中文", "'s", "don't", f"w{k}", "x" * 70, f"{'abcdefgh'[k % 8]}q" * (k % 9 + 1), "a\x01b"]) for _ in range(rnd.randint(1, 40))) for k in range(400)]
    texts += [None, "", "one <|endoftext|> two", "long " * 900, "tab\there\nline"]
    want = [encoder._one_by_one([t])[0] if t else b"" for t in texts]
    calls, lib = [], encoder.lib

    class Counted:
        def encode_batch_fast(self, *given, **options):
            calls.append(given)
            return lib.encode_batch_fast(*given, **options)

    encoder.lib = Counted()
    assert [b"".join(made) for made in encoder.encode_many(texts)] == want
    assert len(calls) < len(texts) / 2  # words new to the task go to the library for many texts at once


# classifier


def test_classifier_learns_what_it_may(spark):
    rnd = random.Random(1)
    rows, labels = [], []
    for k in range(600):
        good = rnd.random() < 0.7
        rows.append((k, prose(k, 80) if good else " ".join(rnd.choice("SPAM!! BUY!! $$$".split()) for _ in range(60)), "en", "s", 0))
        labels.append((k, int(good), 0))
    marks = spark.createDataFrame([*labels, (None, 1, 0), (3, None, 0), (3, labels[3][1], 0)], "doc_id long, quality int, toxic int")
    df = docs(spark, rows + odd_rows())
    got = quality_classifier.classify(with_clashes(df), marks.withColumn("label", F.lit("clash")).withColumn("text", F.lit("clash"))).collect()
    assert len(got) == len(rows) + len(odd_rows())
    for r in got:
        assert 0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.5)
        assert r["held_out"] == (r["doc_id"] is not None and zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1)
    truth = dict((k, q) for k, q, _ in labels)
    held = [r for r in got if r["held_out"] and r["doc_id"] in truth and r["doc_id"] > 10]
    assert sum(r["predicted"] == truth[r["doc_id"]] for r in held) / len(held) > 0.97
    # labels of the held-out third change nothing
    flipped = marks.withColumn("quality", F.when(quality_classifier.held_out(), 1 - F.col("quality")).otherwise(F.col("quality")))
    again = {r["doc_id"]: r["score"] for r in quality_classifier.classify(df, flipped).collect()}
    assert all(again[r["doc_id"]] == r["score"] for r in got)
    # rows that repeat an id do not weigh more
    many = df.union(df.where("doc_id % 3 = 0")).union(df.where("doc_id % 3 = 0"))
    tripled = {r["doc_id"]: r["score"] for r in quality_classifier.classify(many, marks).collect()}
    assert all(tripled[r["doc_id"]] == r["score"] for r in got if r["doc_id"] is not None)
    one_class = quality_classifier.classify(df, marks.where("quality = 1")).head()
    assert one_class["score"] > 0.99
    assert quality_classifier.classify(df, marks.limit(0)).head()["score"] == 0.5


def test_forest_walk_equals_recursion():
    import numpy as np

    rnd = np.random.default_rng(0)
    x, y = rnd.normal(size=(500, 5)), None
    y = (x[:, 0] + x[:, 1] * x[:, 2] > 0).astype(float)
    forest = quality_classifier.fit(x, y)

    def walk(row):
        total = forest.base
        for f, t, v in zip(forest.feature, forest.threshold, forest.leaf, strict=True):
            node = 0
            while node < len(f):
                node = 2 * node + 1 + int(row[f[node]] > t[node])
            total += v[node - len(f)]
        return 1 / (1 + np.exp(-total))

    assert np.allclose(forest.score(x), [walk(r) for r in x])
    assert ((forest.score(x) >= 0.5) == y).mean() > 0.95


# pages


def test_self_closed_svg_hides_nothing():
    page = "<p>one<svg class='a/b>' width=\"1\" />two</p><p>three</p><svg/><p>four</p><svg><path d='M1'/><text>no</text></svg><p>five</p>"
    assert [b.text for b in html_extract.blocks(page)] == ["onetwo", "three", "four", "five"]


def test_extraction_on_held_out_pages(spark):
    model = html_extract.train()
    rows = html_extract.training_rows(html_extract.labelled_pages(150, seed=77))
    wrong = sum(a != b for r, truth in rows for a, b in zip(model.decode(r), truth, strict=True))
    assert wrong / sum(len(t) for _, t in rows) < 0.01
    page = (
        "<html><head><title>no</title><script>var a='<p>no</p>';</script></head><body><header>Site</header><nav><ul><li><a href=/>Home</a></li></ul></nav>"
        "<div class=cookie-notice><p>We use cookies.</p></div><article><h1>A &amp; B</h1><p>First  para\n with <b>bold</b> text, long enough to read.<p>Second &lt;para&gt; &eacute; here.<br>Same block."
        "<aside class='ad'>Buy now</aside><p>Third one ends it.</p></article><section id=comments><article class=comment><p>I disagree with this.</p></article></section><form><p>Subscribe</p></form><footer>&copy; us"
    )
    pages = [(1, "u", page), (2, "u", None), (3, "u", ""), (4, None, "plain words only"), (5, "u", "<p>" * 2000), (6, "u", "<article>" + "<p>Long text goes on and on here.</p>" * 3000), (7, "u", "a < b <!-- open <p>x"), (1, "u", page)]
    df = spark.createDataFrame(pages, "page_id long, url string, html string").withColumn("text", F.lit("clash"))
    got = html_extract.extract(df).collect()
    assert len(got) == len(pages)
    r = next(r for r in got if r["page_id"] == 1)
    assert r["text"] == "A & B\nFirst para with bold text, long enough to read.\nSecond <para> é here. Same block.\nThird one ends it."
    assert all(r["n_chars"] == len(r["text"]) for r in got)
    assert next(r for r in got if r["page_id"] == 2)["text"] == ""
    assert next(r for r in got if r["page_id"] == 6)["text"].count("\n") == 2999
    assert next(r for r in got if r["page_id"] == 4)["text"] == "plain words only"
    assert html_extract.extract(df.limit(0)).count() == 0


#: Written by hand, in layouts that the generator of training pages does not make.
HAND_PAGES = [
    ("<title>T</title><h2>On tides</h2><p>The sea comes in twice a day, and it goes out again.</p><p>So it has been for a long time, as far as anyone can tell.</p>", "On tides\nThe sea comes in twice a day, and it goes out again.\nSo it has been for a long time, as far as anyone can tell."),
    ("<html><head><meta charset=utf-8><title>T</title><link rel=x><p>An open head ends where the first paragraph of the text begins.</p><p>The second one follows it.</p>", "An open head ends where the first paragraph of the text begins.\nThe second one follows it."),
    ("<html><head><title>T</title>Words right after the title end the head as well, and they are read.", "Words right after the title end the head as well, and they are read."),
    ("<html><head></head><body><nav><a href=/>Home</a> <a href=/b>Blog</a></nav><p>A page without any container still has its paragraphs, this one for example.</p><p>They are its text, and there is a second one here.</p><footer>&copy; 2020 Someone</footer></body></html>", "A page without any container still has its paragraphs, this one for example.\nThey are its text, and there is a second one here."),
    ("Only a line of text, nothing else.", "Only a line of text, nothing else."),
]


def test_extraction_of_plain_pages():
    model = html_extract.train()
    for page, text in HAND_PAGES:
        assert html_extract.main_text(page, model) == text


def test_viterbi_finds_the_best_path():
    import itertools

    rnd = random.Random(2)
    chain = html_extract.Chain()
    chain.weights = {f: [rnd.gauss(0, 1), rnd.gauss(0, 1)] for f in "abcdef"}
    chain.steps = [[rnd.gauss(0, 1) for _ in range(2)] for _ in range(2)]
    rows = [[rnd.choice("abcdef") for _ in range(3)] for _ in range(8)]
    scores = chain.scores(rows)
    value = lambda path: sum(s[y] for s, y in zip(scores, path, strict=True)) + sum(chain.steps[a][b] for a, b in zip(path, path[1:], strict=False))
    best = max(itertools.product((0, 1), repeat=8), key=value)
    assert tuple(chain.decode(rows)) == best
    single, double = chain._marginals(rows)
    import math

    z = sum(math.exp(value(p)) for p in itertools.product((0, 1), repeat=8))
    assert single[3] == pytest.approx(sum(math.exp(value(p)) for p in itertools.product((0, 1), repeat=8) if p[3]) / z)
    assert double[0][1] == pytest.approx(sum(math.exp(value(p)) * sum(a == 0 and b == 1 for a, b in zip(p, p[1:], strict=False)) for p in itertools.product((0, 1), repeat=8)) / z)
