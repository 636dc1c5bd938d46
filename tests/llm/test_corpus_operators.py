"""Operators that look at many documents at once, against brute force."""

import math
import random
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from tests.llm.helpers import by_id, docs, empty, odd_rows, prose, with_clashes
from urank.llm import chat, components, packing, sharding, similar, simhash, tokens

# near duplicates


def near_rows():
    rows = [(k, prose(k % 40, 300 + k % 5), "en", "s", 0) for k in range(10, 100)]
    for k in range(100, 160):  # a chain of small edits
        words = prose(3, 900).split()
        words[: k - 100] = [w.upper() for w in words[: k - 100]]
        words[(k * 13) % 900] = "edited"
        rows.append((k, " ".join(words), "en", "s", 0))
    return rows


def test_components_of_near_copies(spark, monkeypatch):
    rows = [*near_rows(), *[r for r in odd_rows() if r[0] not in (None, 5)], (500, "One Two", "en", "s", 0), (501, "one   two", "en", "s", 0), (502, "\x0b", "en", "s", 0)]
    want = simhash.brute_force([(i, t) for i, t, *_ in rows])
    df = with_clashes(docs(spark, rows))
    for segments, crowd in ((2, 64), (2, 1), (4, 64)):  # tables differ, and what is too crowded to be looked up
        monkeypatch.setattr(simhash, "CROWD", crowd)
        got = {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in simhash.near_duplicates(df, segments).collect()}
        assert got == want, (segments, crowd)
    assert want[1][1] == 1 and want[2][1] == 1 and want[502][1] == 1  # nothing but white space: fingerprint zero
    assert want[501][1] == 500 and len({c for _, c in want.values()}) < len(rows)
    assert simhash.near_duplicates(empty(spark)).count() == 0


def test_links_are_looked_up_by_segments(spark, monkeypatch):
    rnd = random.Random(1)
    base = [rnd.getrandbits(64) for _ in range(12)]
    fps = sorted({x ^ sum(1 << b for b in rnd.sample(range(64), rnd.randint(0, 3))) for x in base for _ in range(12)} | {rnd.getrandbits(32) | base[0] >> 32 << 32 for _ in range(30)})
    signed = [x - (1 << 64) if x >> 63 else x for x in fps]
    df = spark.createDataFrame([(x,) for x in signed], "fp long").repartition(3)
    keys = {k: df.select(F.explode(simhash.segment_values(F.col("fp"), k, 2 // k)).alias("key")).distinct().count() for k in (2, 3, 8)}
    assert len(set(keys.values())) == 3  # balls in two halves, exact thirds, exact eighths
    for distance, ways in ((2, ((2, 64), (2, 4), (5, 64))), (1, ((2, 64),)), (3, ((2, 64), (2, 4)))):
        near = lambda x, y, d=distance: ((x ^ y) & (2**64 - 1)).bit_count() <= d
        pairs = {(x, y) for x in signed for y in signed if x < y and near(x, y)}
        for segments, crowd in ways:
            monkeypatch.setattr(simhash, "CROWD", crowd)
            got = {(r["a"], r["b"]) for r in simhash.links(df, segments, distance).collect()}
            assert got <= pairs
            assert connected(signed, got) == connected(signed, pairs)
            if crowd == 64:
                assert got == pairs


def connected(nodes, pairs) -> dict:
    """The smallest member of each node's component."""
    group = {n: n for n in nodes}

    def top(n):
        while group[n] != n:
            n = group[n]
        return n

    for x, y in pairs:
        p, q = top(x), top(y)
        group[max(p, q)] = min(p, q)
    return {n: top(n) for n in nodes}


def shingles(text: str, n: int = 5) -> set:
    words = (text or "").lower().split()
    return {tuple(words[k : k + n]) for k in range(max(1, len(words) - n + 1))}


def test_one_of_each_group_of_similar_texts(spark):
    rows = []
    for k in range(30):
        base = prose(k, 400).split()
        rows.append((3 * k, " ".join(base), "en", "s", 0))
        rows.append((3 * k + 1, " ".join(base[:200] + ["inserted"] + base[200:]), "en", "s", 0))  # similar
        rows.append((3 * k + 2, " ".join(base[:200] + prose(1000 + k, 200).split()), "en", "s", 0))  # half is new
    df = with_clashes(docs(spark, rows))
    got = similar.one_of_each_group(df)
    assert got.columns == df.columns
    assert sorted(r["doc_id"] for r in got.collect()) == sorted([3 * k for k in range(30)] + [3 * k + 2 for k in range(30)])


def groups_by_hand(rows, similarity: float = 0.8) -> dict:
    """The smallest id of each document's group, every pair compared by its whole sets of five-word shingles."""
    sets = {i: shingles(t) for i, t in rows}
    at, group = defaultdict(list), {}

    def top(i):
        while group[i] != i:
            i = group[i]
        return i

    for i in sorted(sets):
        group[i] = i
        common = Counter(j for s in sets[i] for j in at[s])
        for j, n in common.items():
            if n >= similarity * (len(sets[i]) + len(sets[j]) - n) - 1e-9:
                x, y = top(i), top(j)
                group[max(x, y)] = min(x, y)
        for s in sets[i]:
            at[s].append(i)
    return {i: top(i) for i in sets}


def versions(n: int, words: int, replaced: int, first: int = 0) -> list[tuple]:
    """Copies of one text, each with some words replaced."""
    base, rows = [f"w{k}" for k in range(words)], []
    for k in range(first, first + n):
        rnd, text = random.Random(k), list(base)
        for p in rnd.sample(range(words), replaced):
            text[p] = f"x{k}y{p}"
        rows.append((k, " ".join(text), "en", "s", 0))
    return rows


def test_large_group_of_near_copies(spark, monkeypatch):
    monkeypatch.setattr(similar, "BLOCK_SETS", 150)  # several blocks
    monkeypatch.setattr(similar, "STRIP", 100)
    rows = versions(200, 400, 5)
    # near the limit, and only by the text that they are versions of; those of five changes are alone
    second = versions(100, 160, 3, 300) + versions(100, 160, 5, 400) + versions(1, 160, 0, 900)
    rows += [(i, t.replace("w", "v"), *rest) for i, t, *rest in second]
    kept = {r["doc_id"] for r in similar.one_of_each_group(docs(spark, rows)).collect()}
    want = groups_by_hand([(i, t) for i, t, *_ in rows])
    assert kept == {i for i, low in want.items() if i == low} and 90 < len(kept) < 110


def test_links_are_decided_on_whole_texts(spark):
    rows = []
    for k in range(80):  # similarity about 0.8, some just over it and some just under it
        words = prose(k, 700).split()
        words = [f"{w}{k}" for w in words]
        other = list(words)
        for p in random.Random(k).sample(range(700), 16):
            other[p] = "new"
        rows += [(2 * k, " ".join(words), "en", "s", 0), (2 * k + 1, " ".join(other), "en", "s", 0)]
    want = groups_by_hand([(i, t) for i, t, *_ in rows])
    got = {r["doc_id"]: r["component_id"] for r in similar.similar_groups(docs(spark, rows)).collect()}
    assert got == want and 10 < sum(i != low for i, low in want.items()) < 70
    five = [similar.packed(similar.shingle_set(" ".join(f"w{n}" for n in range(5 + k)))) for k in range(6)]
    assert similar.alike(five[3], five[4], 0.8) and not similar.alike(five[2], five[3], 0.8)  # 4 of 5, 3 of 4


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 2**32), st.integers(2, 40), st.integers(2, 40))
def test_blocks_connect_like_all_pairs(seed, n, words):
    rnd = np.random.default_rng(seed)
    base = np.unique(rnd.integers(0, 2**48, words, dtype=np.uint64))
    sets = [np.unique(np.where(rnd.random(len(base)) < 0.12, rnd.integers(0, 2**48, len(base), dtype=np.uint64), base)) for _ in range(n)]
    pairs = {(i, j) for i in range(n) for j in range(i) if similar.alike(similar.packed(sets[i]), similar.packed(sets[j]), 0.8)}
    block = rnd.integers(0, 2, n)
    found = set()
    for chosen in ([0], [1], [0, 1]):
        at = np.flatnonzero(np.isin(block, chosen))
        if len(at):
            a, b = similar.block_links([int(x) for x in at], [int(x) for x in at], block[at], [sets[x] for x in at], 0.8)
            found |= set(zip(a, b, strict=True))
    assert found <= pairs | {(j, i) for i, j in pairs}
    assert connected(range(n), found) == connected(range(n), pairs)


def test_sets_in_pieces(monkeypatch):
    text = prose(3, 2000)
    whole = similar.shingle_set(text)
    assert (similar.unpacked(similar.packed(whole)) == whole).all() and len(whole) == len(shingles(text))
    monkeypatch.setattr(similar, "PIECE_BYTES", 50)
    assert (similar.shingle_set(text) == whole).all()


def test_equal_fingerprints_are_verified(spark):
    often = "over and under " * 500
    rows = [(k, often + " ".join(f"t{k}w{n}" for n in range(100)), "en", "s", 0) for k in range(3)]
    assert len({simhash.fingerprint(t, 2) for _, t, *_ in rows}) == 1
    rows.append((3, rows[0][1].upper(), "en", "s", 0))
    got = {r["doc_id"]: r["component_id"] for r in similar.similar_groups(docs(spark, rows)).collect()}
    assert got == {0: 0, 1: 1, 2: 2, 3: 0}


def test_dedup_stage_searches_by_simhash(spark, monkeypatch):
    import corpus_pipeline

    rows = [(2 * k, prose(k, 400), "en", "s", 0) for k in range(8)] + [(2 * k + 1, prose(k, 400) + " end", "en", "s", 0) for k in range(8)]
    rows += [(20, None, "en", "s", 0), (21, " ", "en", "s", 0), (22, prose(90, 150), "en", "s", 0), (23, prose(90, 120), "en", "s", 0)]
    texts = spark.createDataFrame([(i, t) for i, t, *_ in rows], "node long, text string")
    got = {(r["a"], r["b"]) for r in simhash.text_links(texts).collect()}
    by_hand = simhash.brute_force([(i, t) for i, t, *_ in rows])
    assert connected([i for i, *_ in rows], got) == {i: low for i, (_, low) in by_hand.items()} and len(got) > 4
    want = groups_by_hand([(i, t) for i, t, *_ in rows[:16]])
    near = {b for a, b in got if want.get(a) == want.get(b, -1)}
    # without the join's keys, what the fingerprints find is still linked, and checked
    monkeypatch.setattr(similar, "_shared", lambda texts, *_: texts.sparkSession.createDataFrame([], "key long, node long, n int, pos int, hub int, m long"))
    kept = {r["doc_id"] for r in corpus_pipeline.drop_near_duplicates(spark, docs(spark, rows), "").collect()}
    assert kept == {i for i, *_ in rows} - near - {21} and near


def test_workers_give_tables_back():
    from urank.llm import common

    encoder = tokens.word_encoder(tokens.tokenizer_path("word_bpe_49k.json"))
    assert tokens.word_encoder(tokens.tokenizer_path("word_bpe_49k.json")) is encoder
    common.forget_tables()
    assert tokens.word_encoder.cache_info().currsize == 0


def test_memory_goes_back_when_a_task_ends():
    import re
    from pathlib import Path

    from urank.llm import common, decontaminate

    def held() -> float:
        return int(re.search(r"\nPss_Anon:\s+(\d+)", Path("/proc/self/smaps_rollup").read_text())[1]) / 1024

    def run(batches):
        for batch in batches:
            parts = [bytes(8_000) for _ in range(25_000)]
            pins.extend(parts[::1_000])  # allocators can't shrink their heap past these by themselves
            yield batch

    pins: list[bytes] = []
    before = held()
    assert list(common.giving_back(run)(iter([1]))) == [1]
    assert held() - before < 60 and len(pins) == 25
    decontaminate._index("k", [("a", "one two")], 10)
    common.forget_tables()
    assert not decontaminate._built


def test_encoder_tables_hold_so_many_parts_together(monkeypatch):
    monkeypatch.setattr(tokens, "TABLE_SIZE", 400)
    encoder = tokens.WordEncoder(tokens.tokenizer_path("word_bpe_49k.json"))
    letters = "abcdefghijklmnopqrstuvwxyz"
    for at in range(0, 676, 26):
        text = " ".join(f"q{a}{b}" for a in letters[at // 26] for b in letters)
        assert b"".join(encoder.encode(text)) == encoder._one_by_one([text])[0]
        assert len(encoder.table) + len(encoder.older) <= 400


def test_equal_ids_and_missing_ids(spark):
    rows = [*odd_rows(), (5, prose(60), "en", "a", 1), (5, prose(61), "en", "a", 1), (None, prose(62), "en", "a", 1), (None, prose(62), "en", "a", 1), (None, prose(5), "en", "a", 1)]
    df = docs(spark, rows)
    assert simhash.near_duplicates(df).count() == len(rows)
    kept = Counter((r["doc_id"], r["text"]) for r in similar.one_of_each_group(df).collect())
    assert set(kept.values()) == {1}
    assert {t for i, t in kept if i == 5} == {prose(1), prose(60), prose(61)}  # texts that share an id stay, copies go
    assert (6, prose(1)) not in kept and {t for i, t in kept if i is None} == {prose(5), prose(62)}
    assert {i for i, _ in kept} == {1, 4, 5, 7, 8, 9, None}  # 2 and 3 have no words either
    assert similar.one_of_each_group(empty(spark)).count() == 0


def test_fingerprint_in_pieces(monkeypatch):
    text = prose(3, 2000)
    whole = simhash.fingerprint(text)
    monkeypatch.setattr(simhash, "PIECE_WORDS_BYTES", 50)
    assert simhash.fingerprint(text) == whole


@pytest.mark.parametrize("shape", ["chain", "star", "random", "none"])
def test_components(spark, shape):
    rnd = random.Random(5)
    edges = {"chain": [(k, k + 1) for k in range(0, 120)], "star": [(7, k) for k in range(100)], "random": [(rnd.randint(0, 300), rnd.randint(0, 300)) for _ in range(200)], "none": [(None, 1), (4, 4)]}[shape]
    got = {r["node"]: r["root"] for r in components.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    parent = {}
    find = lambda x: x if parent.setdefault(x, x) == x else find(parent[x])
    for a, b in edges:
        if a is not None and b is not None:
            x, y = find(a), find(b)
            parent[max(x, y)] = min(x, y)
    assert set(got) == set(parent)
    groups = defaultdict(set)
    for n in parent:
        groups[find(n)].add(got[n])
    assert all(len(g) == 1 for g in groups.values()) and len({next(iter(g)) for g in groups.values()}) == len(groups)


# packing


@settings(max_examples=40, deadline=None)
@given(st.lists(st.integers(1, 100), max_size=120))
def test_bins_hold_everything_once(lengths):
    bins = packing.pack_block(lengths, 100)
    assert sorted(i for b in bins for i in b) == list(range(len(lengths)))
    assert all(0 < sum(lengths[i] for i in b) <= 100 for b in bins)
    assert packing.fewest_bins(lengths, 100) <= len(bins) <= len(packing.in_turn(lengths, 100))


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 12), max_size=8))
def test_bound_and_bins_against_all_packings(lengths):
    best = len(lengths)

    def place(k, bins):
        nonlocal best
        if len(bins) >= best and k < len(lengths):
            return
        if k == len(lengths):
            best = min(best, len(bins))
            return
        for b in range(len(bins)):
            if bins[b] + lengths[k] <= 12:
                place(k + 1, [*bins[:b], bins[b] + lengths[k], *bins[b + 1 :]])
        place(k + 1, [*bins, lengths[k]])

    place(0, [])
    assert packing.fewest_bins(lengths, 12) <= best <= len(packing.pack_block(lengths, 12)) <= best + 1


def test_the_search_empties_bins():
    rnd = random.Random(4)
    lengths = [min(4095, int(rnd.lognormvariate(6, 0.9)) + 2) for _ in range(3000)]
    start = packing.in_turn(lengths)
    search = packing.Search([list(b) for b in start], lengths)
    squares = sum(f * f for f in search.fill)
    bins = search.run()
    fewest = packing.fewest_bins(lengths, 4096)
    assert len(start) > 1.1 * fewest and len(bins) <= fewest + 1
    assert sum(sum(lengths[i] for i in b) ** 2 for b in bins) > squares
    # moves alone can't pair these; an exchange can, and one of two for one
    assert len(packing.Search([[0, 1], [2, 3]], [6, 3, 7, 2], 10).run()) == 2
    assert len(packing.Search([[0, 1], [2], [3]], [3, 3, 4, 6], 10).run()) == 2
    assert len(packing.Search([[0, 1, 2], [3]], [4, 3, 1, 5], 8).run()) == 2


def test_packing_round_trip(spark):
    rows = [(k, prose(k, 30 + 37 * (k % 60)), "en", "s", 0) for k in range(150)] + odd_rows()
    got = packing.pack(with_clashes(docs(spark, rows))).collect()
    lib = tokens.WordEncoder(tokens.tokenizer_path("word_bpe_49k.json"))
    want = Counter()
    for i, text, *_ in rows:
        ids = (lib._one_by_one([text])[0] if text else b"") + b"\x01\0\0\0"
        for p in range(0, len(ids), 4 * 4096):
            want[i, p // (4 * 4096), p // 4, len(ids[p : p + 4 * 4096]) // 4, zlib.crc32(ids[p : p + 4 * 4096])] += 1
    assert Counter((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in got) == want
    by = defaultdict(list)
    for r in got:
        by[r["sequence_id"]].append((r["offset"], r["length"]))
    for parts in by.values():
        at = 0
        for offset, n in sorted(parts):
            assert offset == at
            at += n
        assert at <= 4096
    fewest = math.ceil(sum(r["length"] for r in got) / 4096)
    short = [r["length"] for r in got if r["length"] < 4096]
    assert len(by) <= len(got) - len(short) + packing.fewest_bins(short, 4096) + 1
    report = packing.packing_report(packing.pack(docs(spark, rows))).head()
    assert (report["n_pieces"], report["fewest"]) == (len(got), fewest) and report["mean_fill"] > 0.9
    assert packing.pack(empty(spark)).count() == 0


# sharding


def shards_by_hand(rows):
    for r in rows:
        assert r["law"] == "rows" and r["grown_shard"] is None
    counts = Counter(r["shard"] for r in rows)
    slots = defaultdict(list)
    for r in rows:
        slots[r["shard"]].append(r["slot"])
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    return counts


def test_shards(spark, monkeypatch):
    rnd = random.Random(8)
    rows = [(k, prose(k, 5), "en", "big" if k % 3 == 0 else f"s{rnd.randint(0, 30)}", 0) for k in range(10, 1000)] + odd_rows()
    answers = []
    for bucket in (1_000, 50):
        monkeypatch.setattr(sharding, "BUCKET_ROWS", bucket)
        got = sharding.shard(with_clashes(docs(spark, rows)).repartition(5)).collect()
        assert Counter(r["doc_id"] for r in got) == Counter(r[0] for r in rows)
        counts = shards_by_hand(got)
        assert set(counts) == set(range(16)) and max(counts.values()) - min(counts.values()) <= 1
        big = Counter(r["shard"] for r in got if r["source_"] == "1big")
        wanted = sum(big.values()) / 16
        assert all(abs(n - wanted) <= 4 for n in big.values())  # every other source is off by one at most
        answers.append(sorted((r["shard"], r["slot"], str(r["doc_id"])) for r in got))
    assert answers[0] == answers[1]  # buckets decide where ranks are made, not what they are
    text = {str(r[0]): r[1] for r in rows}
    for r in got:
        data = (text[str(r["doc_id"])] or "").encode()
        assert (r["size"], r["text_crc32"]) == (len(data) + 1, zlib.crc32(data))
    mix = sharding.mixture(sharding.shard(docs(spark, rows)))
    assert mix.agg(F.sum("n")).head()[0] == len(rows)
    assert sharding.shard(empty(spark)).count() == 0
    few = sharding.shard(docs(spark, rows[-5:])).collect()
    assert len(few) == 5 and max(shards_by_hand(few).values()) == 1


# conversations


def test_snapshots_collapse(spark, monkeypatch):
    rnd = random.Random(2)
    convs, n = {}, 0
    for k in range(40):
        full = [(rnd.choice(["user", "assistant", None]), rnd.choice(["hi", "no", "", None])) for _ in range(rnd.randint(1, 6))]
        for size in {len(full), rnd.randint(1, len(full))}:
            convs[n] = full[:size]
            n += 1
    convs[n] = [("user", f"turn {k}") for k in range(700)]
    rows = [(c, t * 2, role, text) for c, turns in convs.items() for t, (role, text) in enumerate(turns)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("part", F.lit("clash")).repartition(3)
    want = {}
    for c, turns in convs.items():
        prefix = any(len(o) > len(turns) and o[: len(turns)] == turns for o in convs.values())
        first = min(d for d, o in convs.items() if o == turns) == c
        if not prefix and first:
            want[c] = "".join(f"<|im_start|>{r or 'user'}\n{t or ''}<|im_end|>\n" for r, t in turns)
    for turns_in_range, part_bytes in ((1024, 64 << 20), (3, 2000)):  # ranges decide where sums are made, not what they are
        monkeypatch.setattr(chat, "RANGE", turns_in_range)
        got, parts = defaultdict(str), Counter()
        for r in sorted(chat.rendered(df, part_bytes).collect(), key=lambda r: (r["conv_id"], r["part"])):
            got[r["conv_id"]] += r["text"]
            parts[r["conv_id"]] += 1
        assert dict(got) == want
        assert max(parts.values()) == (1 if part_bytes > 2000 else 3) or part_bytes == 2000 and parts[n] > 2
    assert chat.rendered(df.limit(0)).count() == 0
    odd = [(None, None, None, None), (None, 1, "user", "x"), (3, 1, "user", "a"), (3, 1, "user", "a"), (4, 2, "user", "b"), (4, 2, "assistant", "z"), (4, 2, "user", "a")]
    found = {r["conv_id"]: (r["n_turns"], r["text"]) for r in chat.rendered(spark.createDataFrame(odd, "conv_id long, turn long, role string, text string")).collect()}
    assert {c: n for c, (n, _) in found.items()} == {None: 2, 3: 2, 4: 3}
    assert [x[0] for x in found[4][1].split("\n")[1::2]] == ["z", "a", "b"]  # turns of one number go by role and text


def test_queries_are_registered():
    import __spark_entry__ as entry

    names = entry.queries()
    assert "pipeline" in names and all(any(n.startswith(f"op{k}_") for n in names) for k in range(1, 11))


def test_pipeline_against_brute_force(spark, small):
    """Every stage but the first (native, checked elsewhere) is repeated here without the engine."""
    import corpus_pipeline
    from urank.llm import decontaminate, quality_rules, secret_scan
    from urank.llm.common import load

    packed = corpus_pipeline.run(spark, small).collect()
    docs_, bench = load(spark, small, "documents"), load(spark, small, "benchmark")
    texts = {r["doc_id"]: r["text"] for r in docs_.collect()}
    verdicts = by_id(quality_rules.quality_rules(docs_))
    left = [i for i in sorted(texts) if verdicts[i]["kept"]]
    groups = groups_by_hand([(i, texts[i]) for i in left])
    once = {i for i, low in groups.items() if i == low}
    assert len(left) * 0.7 < len(once) < len(left)
    index = decontaminate.WindowIndex([(r["item_id"], r["text"]) for r in bench.collect()])
    left = {i for i in once if not index.scan(texts[i])[1]}
    assert {r["doc_id"] for r in packed} == left
    scanner, lib = secret_scan.Scanner(), tokens.WordEncoder(tokens.tokenizer_path("word_bpe_49k.json"))
    sizes = Counter()
    for r in packed:
        sizes[r["doc_id"]] += r["length"]
    for i in left:
        assert sizes[i] == len(lib._one_by_one([secret_scan.redacted(texts[i], scanner)])[0]) // 4 + 1
    assert any(scanner.spans(texts[i]) for i in left)


def test_stages_take_odd_rows(spark):
    import corpus_pipeline

    bench = spark.createDataFrame([(1, prose(1, 20))], "item_id long, text string")
    for rows in (docs(spark, odd_rows()), empty(spark)):
        out = corpus_pipeline.drop_low_quality(spark, rows, "")
        out = corpus_pipeline.drop_near_duplicates(spark, out, "")
        from urank.llm import decontaminate

        out = corpus_pipeline.redact_secrets(spark, decontaminate.decontaminated(out, bench), "")
        assert out.columns == rows.columns
        assert corpus_pipeline.pack_sequences(spark, out, "").columns[0] == "doc_id"
