"""Text operators against brute force, planted cases and awkward rows."""

import binascii
import re
from collections import Counter

import numpy as np
import pandas as pd
from graphsketch import _tokenizer_assets
import pytest
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st

from graphsketch.llm import line_dedup, mixing, packing, quality_rules, simhash
from graphsketch.llm.common import word_count

from .conftest import prose

WORDS = re.compile("[^\x20\x09-\x0d]+")
VOCABULARY = _tokenizer_assets.path("byte_bpe_50k.json")


# ---- line dedup ------------------------------------------------------------


def test_line_dedup_deletes_later_copies_of_passages(spark, documents):
    passage = prose(50, 60, 20)
    single = prose(51, 55, 55)
    rows = [(1, prose(1, 80) + "\n" + passage + "\n" + prose(2, 40)), (2, prose(3, 40) + "\n" + passage), (3, passage + "\n" + prose(4, 80) + "\n" + single), (4, prose(5, 30) + "\n" + single + "\n" + prose(6, 30)), (5, prose(7, 200)), (6, "Short line.\n" + prose(8, 60)), (7, "Short line.\n" + prose(9, 60))]
    got = {r["doc_id"]: r for r in line_dedup.delete_repeats(documents(rows)).collect()}
    assert sum(passage in r["text"] for r in got.values()) == 1 and passage in got[1]["text"]
    assert single in got[3]["text"] and single not in got[4]["text"]
    for i in (1, 5, 6, 7):
        assert got[i]["text"] == dict(rows)[i] and got[i]["removed_words"] == 0
    assert got[2]["text"] == prose(3, 40) and got[2]["removed_words"] == 60


def test_line_dedup_guarantee_against_brute_force(spark, documents):
    """No run of 50 words or more survives whole at a later place, and every deleted line has an equal one at an earlier place."""
    rng = np.random.default_rng(0)
    pool = [prose(100 + i, int(rng.integers(3, 40)), 100) for i in range(25)]
    rows = [(d, "\n".join(pool[i] if rng.random() < 0.8 else prose(int(10_000 * d + k), 8) for k, i in enumerate(rng.integers(0, 25, 14)))) for d in range(14)]
    got = line_dedup.delete_repeats(documents(rows)).orderBy("doc_id").collect()
    earlier = set()
    for r, (_, text) in zip(got, rows, strict=True):
        for i, line in enumerate(text.split("\n")):
            if i in set(r["removed_lines"]):
                assert line in earlier
            earlier.add(line)
    seen = {}
    for d, text in rows:
        lines = text.split("\n")
        removed = set(next(r for r in got if r["doc_id"] == d)["removed_lines"])
        for i in range(len(lines)):
            words, j = 0, i
            while j < len(lines) and words < line_dedup.GUARANTEE_WORDS:
                words += len(lines[j].split())
                j += 1
            if words >= line_dedup.GUARANTEE_WORDS:
                run = tuple(lines[i:j])
                if run in seen:
                    assert any(k in removed for k in range(i, j)), (d, i, j)
                seen.setdefault(run, (d, i))


def test_line_dedup_extends_against_the_copy_that_shares_more(spark, documents):
    """The first document shares the middle line only, the second shares the lines around it too."""
    rows = []
    for k in range(16):
        before, middle, after = (prose(1000 + 10 * k + i, n, n) for i, n in enumerate((25, 30, 24)))
        shared = "\n".join([before, middle, after])
        rows += [(10 * k + i, prose(2000 + 10 * k + i, 48) + "\n" + inner + "\n" + prose(3000 + 10 * k + i, 48)) for i, inner in enumerate([middle, shared, shared])]
    got = {r["doc_id"]: r for r in line_dedup.delete_repeats(documents(rows)).collect()}
    assert [got[10 * k + 2]["removed_words"] for k in range(16)] == [79] * 16
    assert all(got[10 * k]["removed_words"] == 0 and got[10 * k + 1]["removed_words"] in (0, 30) for k in range(16))


def test_line_dedup_awkward(spark, documents, awkward):
    docs = documents(awkward, clashes=True)
    got = line_dedup.delete_repeats(docs).collect()
    assert len(got) == len(awkward)
    by = {}
    for r in got:
        by.setdefault(r["doc_id"], []).append(r)
    assert by[3][0]["text"] is None and by[4][0]["text"] == ""
    assert by[1][0]["text"] == prose(2, 120)
    assert [r["text"] for r in by[2]] == ["", ""], "rows with equal id and text get equal results"
    assert line_dedup.delete_repeats(documents([])).count() == 0
    assert line_dedup.deduplicated(docs).columns == docs.columns


# ---- SimHash ---------------------------------------------------------------


def brute_fingerprint(text):
    words = WORDS.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
    if not words:
        return 0
    grams = [" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or [" ".join(words)]
    hashes = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


@settings(max_examples=60, deadline=None)
@given(st.text(alphabet=st.sampled_from("aBÄ \t\n\x1c z\U0001f600"), max_size=60))
def test_fingerprints(text):
    assert simhash.fingerprint(text) == brute_fingerprint(text)


def test_index_finds_all_pairs():
    rng = np.random.default_rng(0)
    codes = rng.integers(0, 1 << 63, 40, dtype=np.uint64)
    near = [int(c) ^ sum(1 << int(b) for b in rng.integers(0, 64, rng.integers(0, 6))) for c in codes for _ in range(30)]
    codes = np.unique(np.array(near, np.uint64))
    index = simhash.GrayIndex(codes)
    got = {(int(a), int(b)) for q, c in index.within(codes, 3) for a, b in zip(q, c, strict=True)}
    want = {(int(a), int(b)) for a, b in zip(*np.nonzero(np.bitwise_count(codes[:, None] ^ codes[None]) <= 3), strict=True)}
    assert got == want


@pytest.mark.parametrize(("blocks", "part_rows"), [(4, 16_384), (4, 25), (5, 50)])
def test_links_span_the_components(spark, blocks, part_rows):
    rng = np.random.default_rng(1)
    codes = np.unique(np.array([int(c) ^ sum(1 << int(b) for b in rng.integers(0, 64, rng.integers(0, 7))) for c in rng.integers(0, 1 << 63, 12, dtype=np.uint64) for _ in range(60)], np.uint64))
    links = simhash.near_links(spark.createDataFrame([(int(c),) for c in codes.view(np.int64)], "code long"), 3, blocks, part_rows).toPandas()
    parent, at = np.arange(len(codes)), {int(c): i for i, c in enumerate(codes.view(np.int64))}
    simhash.unite(parent, np.array([at[u] for u in links["u"]], int), np.array([at[v] for v in links["v"]], int))
    want = np.arange(len(codes))
    a, b = np.nonzero(np.bitwise_count(codes[:, None] ^ codes[None]) <= 3)
    simhash.unite(want, a, b)
    assert np.array_equal(parent, want)


def test_near_duplicates_end_to_end(spark, documents, awkward):
    base = prose(20, 400)
    words = base.split(" ")
    near = " ".join([*words[:200], "changed", *words[201:]])
    rows = [*awkward, (20, base), (21, near), (22, base.upper())]
    got = simhash.near_duplicates(documents(rows, clashes=True)).collect()
    assert len(got) == len(rows)
    prints = [simhash.fingerprint(t) for _, t, *_ in rows]
    ids = [r[0] for r in rows]
    parent = np.arange(len(rows))
    codes = np.array(prints, np.uint64)
    a, b = np.nonzero(np.bitwise_count(codes[:, None] ^ codes[None]) <= 3)
    simhash.unite(parent, a, b)
    want = Counter((ids[i], min((ids[j] for j in range(len(rows)) if parent[j] == parent[i] and ids[j] is not None), default=None)) for i in range(len(rows)))
    assert Counter((r["doc_id"], r["component_id"]) for r in got) == want
    assert dict((r["doc_id"], r["component_id"]) for r in got)[22] == 20
    assert simhash.near_duplicates(documents([])).count() == 0
    kept = simhash.keep_one_per_group(documents(rows)).collect()
    assert sorted(str(r["doc_id"]) for r in kept) == sorted(str(i) for i in {c for _, c in want})


def test_every_component_keeps_one_row_without_ids_and_under_shared_ids(spark, documents):
    unrelated = [prose(300 + i, 80) for i in range(12)]
    rows = [(None, t) for t in unrelated[:6]] + [(None, unrelated[0]), (None, None), (None, "")]
    rows += [(1, unrelated[6]), (1, unrelated[7]), (1, unrelated[7]), (2, unrelated[8]), (None, unrelated[8]), (3, unrelated[8])]
    kept = simhash.keep_one_per_group(documents(rows, clashes=True))
    got = Counter((r["doc_id"], r["text"] or "") for r in kept.collect())
    assert got == Counter([(None, t) for t in unrelated[:6]] + [(None, ""), (1, unrelated[6]), (1, unrelated[7]), (2, unrelated[8])])
    assert kept.columns == documents(rows, clashes=True).columns


# ---- packing ---------------------------------------------------------------


def test_first_fit_takes_the_first_room():
    fit, rooms = packing.FirstFit(100), []
    rng = np.random.default_rng(0)
    for size in rng.integers(1, 101, 500):
        want = next((i for i, r in enumerate(rooms) if r >= size), len(rooms))
        if want == len(rooms):
            rooms.append(100)
        rooms[want] -= size
        assert fit.place(int(size)) == want


@settings(max_examples=80, deadline=None)
@given(st.lists(st.integers(1, 700), max_size=60))
def test_plans_hold_every_token_once(tokens):
    plan = packing.plan_group(tokens, 256, 8)
    spans = {}
    for seq in plan:
        assert 0 < sum(p[2] for p in seq) <= 256
        for d, start, length in seq:
            assert length > 0
            spans.setdefault(d, []).append((start, length))
    for d, n in enumerate(tokens):
        at = 0
        for start, length in sorted(spans[d]):
            assert start == at
            at += length
        assert at == n


def test_equal_rests_leave_little_padding():
    plan = packing.plan_group([1500] * 400)
    assert len(plan) * 2048 <= 1500 * 400 * 1.01 + 2048


def test_encoder_equals_the_vocabulary_library():
    from tokenizers import Tokenizer

    slow, fast = Tokenizer.from_file(VOCABULARY), packing.encoder(VOCABULARY)
    texts = ["", "Hello  world\n\n x", "<|endoftext|> a", "café ²½ \x1c z", "it's we'll     end ", prose(1, 300), "\U0001f600\U0001f600 a\tb"]
    for text, ids in zip(texts, fast(texts), strict=True):
        assert ids.tolist() == slow.encode(text, add_special_tokens=False).ids, text


def test_packing_round_trip(spark, documents, awkward):
    rows = [*awkward, *[(100 + i, prose(200 + i, 30 + 37 * i)) for i in range(30)]]
    got = packing.pack(documents(rows, clashes=True), VOCABULARY, group_docs=10).toPandas()
    encode = packing.encoder(VOCABULARY)
    want = Counter((-1 if i is None else i, encode([t or ""])[0].astype("<u4").tobytes() + (1).to_bytes(4, "little")) for i, t, *_ in rows)
    seen = Counter()
    got["key"] = got["doc_id"].fillna(-1).astype("int64")
    assert got.groupby("sequence_id")["length"].sum().max() <= 2048
    ordered = got.sort_values(["sequence_id", "offset"])
    assert (ordered.groupby("sequence_id")["length"].cumsum() - ordered["length"] == ordered["offset"]).all()
    unique = {i for i, n in Counter(r[0] for r in rows).items() if n == 1 and i is not None}
    for key, part in got[got["key"].isin(unique)].sort_values(["key", "start"]).groupby("key"):
        assert (part["length"].cumsum() - part["length"] == part["start"]).all()
        seen[key, b"".join(part["ids"])] += 1
        assert part["doc_tokens"].iloc[0] == part["length"].sum()
    assert seen == Counter({k: n for k, n in want.items() if k[0] in unique})
    assert got["length"].sum() == sum(n * len(k[1]) // 4 for k, n in want.items())
    digest = packing.pack(documents(rows), VOCABULARY, group_docs=10).selectExpr("ids", "crc32(ids) AS c").toPandas()
    assert all(binascii.crc32(i) == c for i, c in zip(digest["ids"], digest["c"], strict=True))
    assert packing.pack(documents([]), VOCABULARY).count() == 0
    assert packing.padding(packing.pack(documents(rows), VOCABULARY)).first()["share"] < 0.1


# ---- quality rules ---------------------------------------------------------


def brute_base(text):
    words = WORDS.findall(text or "")
    hit, runs = set(), Counter(tuple(words[i : i + 5]) for i in range(len(words) - 4))
    for i in range(len(words) - 4):
        if runs[tuple(words[i : i + 5])] > 1:
            hit |= set(range(i, i + 5))
    lines, seen, dups = (text or "").split("\n"), set(), 0
    for line in lines:
        if WORDS.search(line):
            dups += line in seen
            seen.add(line)
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text or "")), dups, len(hit)


@settings(max_examples=80, deadline=None)
@given(st.text(alphabet=st.sampled_from("ab# \n|é\t"), max_size=80))
def test_base_measures(text):
    v = quality_rules.judge(text)
    assert (v.n_words, v.word_chars, v.n_symbols, v.n_dup_lines, v.n_repeat_words) == brute_base(text)
    assert v.base_failed == (v.n_words < 10 or 100 * v.n_repeat_words > 20 * v.n_words)


def test_rules_reject_junk_and_keep_prose(spark, documents, awkward):
    junk = {"bars": "\n".join(" | ".join(f"item{i}{j}" for j in range(9)) for i in range(5)), "symbols": " ".join(f"{w}###" for w in prose(3, 60).split()), "shouts": " ".join(f"{w.upper()}!!" for w in prose(4, 60).split()), "same": "the " * 80}
    for name, text in junk.items():
        assert not quality_rules.judge(text).kept, name
    text = prose(5, 100)
    v = quality_rules.judge("Home | About | Log in\n" + text + "\nAll rights reserved.")
    assert v.kept and v.clean == text and v.removed_lines == 2
    docs = documents(awkward, clashes=True)
    got = quality_rules.apply_rules(docs).collect()
    assert len(got) == len(awkward) and all(r["quality"]["kept"] <= (not r["quality"]["base_failed"]) for r in got)
    clean = quality_rules.keep_clean(docs)
    assert clean.columns == docs.columns
    assert {r["doc_id"] for r in clean.collect()} == {1, 2, 6, None}
    assert quality_rules.apply_rules(documents([])).count() == 0


# ---- mixing ----------------------------------------------------------------


def brute_targets(sizes):
    """Sizes by source in order; weights 1, 2, 3 repeating; caps at three times, excess shared again."""
    weight, total, target, open_ = [i % 3 + 1 for i in range(len(sizes))], sum(sizes), [0.0] * len(sizes), set(range(len(sizes)))
    rest = float(total)
    while open_:
        level = rest / sum(weight[i] for i in open_)
        full = [i for i in open_ if level * weight[i] > 3 * sizes[i]]
        if not full:
            for i in open_:
                target[i] = level * weight[i]
            break
        for i in full:
            target[i] = 3.0 * sizes[i]
            rest -= target[i]
            open_.discard(i)
    return target


def test_mixing_targets_and_taken(spark, documents, awkward):
    rng = np.random.default_rng(0)
    rows = [(i, prose(i, int(rng.integers(1, 300))), f"s{int(rng.integers(0, 7)) if rng.random() < 0.6 else 0}") for i in range(300)]
    rows += [(1000 + i, t, s) for i, (_, t, s) in enumerate(awkward)]
    got = mixing.mix(documents(rows, clashes=True), block_words=16, shard_docs=64).toPandas()
    assert len(got) == len(rows)
    size = {r[0]: len(WORDS.findall(r[1] or "")) for r in rows}
    assert all(size[d] == s for d, s in zip(got["doc_id"], got["size"], strict=True))
    names = sorted({r[2] for r in rows if r[2] is not None}, key=lambda s: s.encode()) + [None]
    totals = [sum(size[r[0]] for r in rows if r[2] == n) for n in names]
    got["src"] = got["doc_id"].map({r[0]: names.index(r[2]) for r in rows})
    for (i, part), target in zip(sorted(got.groupby("src"), key=lambda x: x[0]), brute_targets(totals), strict=True):
        assert part["source_size"].iloc[0] == totals[i] and np.isclose(part["target"].iloc[0], target)
        assert abs(part["taken"].sum() - target) <= 16 + 1e-6, (i, totals[i], target, part["taken"].sum())
    assert (got["taken"] <= 3 * got["size"]).all() and (got["taken"] >= 0).all()
    again = mixing.mix(documents(rows[::-1]).repartition(7), block_words=16, shard_docs=64).toPandas()
    pd.testing.assert_series_equal(got.sort_values("doc_id")["taken"].reset_index(drop=True), again.sort_values("doc_id")["taken"].reset_index(drop=True))
    assert mixing.mix(documents([])).count() == 0
    assert mixing.mix(documents([(1, None), (2, "")])).selectExpr("sum(taken) AS t").first()["t"] == 0


def test_mixed_documents_hold_the_taken_words(spark, documents):
    docs = documents([(i, prose(i, 20 + i), f"s{i % 4}") for i in range(60)])
    plan = {r["doc_id"]: r["taken"] for r in mixing.mix(docs).collect()}
    mixed = mixing.mixed_documents(docs)
    words = mixed.select("doc_id", word_count(mixed["text"]).alias("n")).groupBy("doc_id").sum("n").collect()
    assert {r[0]: r[1] for r in words} == {d: n for d, n in plan.items() if n}
    assert mixed.columns == docs.columns


def test_apportionment_is_by_highest_quotients(spark):
    rng = np.random.default_rng(2)
    for seats in (0, 1, 7, 100, 1003):
        shares = [int(x) for x in rng.integers(0, 1000, 9)]
        df = spark.createDataFrame([(0, i, s) for i, s in enumerate(shares)], "g int, i int, share long")
        from pyspark.sql import functions as F

        got = {r["i"]: r["quota"] for r in mixing.apportion(df, "share", F.lit(seats), ["g"], ["i"]).collect()}
        won = Counter()
        for _ in range(seats):
            best = max(range(9), key=lambda i: (shares[i] / (2 * won[i] + 1), -i))
            won[best] += 1
        assert got == {i: won[i] for i in range(9)}, (seats, shares)


@pytest.mark.parametrize("words", [5, 10, 15, 100])
def test_short_documents_over_many_shards_reach_the_target(spark, documents, words):
    rows = [(i, prose(i, words, words), "a") for i in range(600)] + [(1000 + i, prose(i, words, words), "b") for i in range(500)] + [(2000 + i, prose(i, 40), "c") for i in range(300)]
    got = mixing.mix(documents(rows), shard_docs=4).toPandas()
    assert len(got) == len(rows) and (got["taken"] <= 3 * got["size"]).all() and (got["taken"] >= 0).all()
    for _, part in got.groupby("source"):
        assert abs(part["taken"].sum() - part["target"].iloc[0]) <= mixing.BLOCK_WORDS


def test_what_a_cell_cannot_take_goes_to_cells_with_room(spark):
    cells = spark.createDataFrame([("a", 0, 10, 640), ("a", 1, 10, 0), ("a", 2, 300, 64), (None, 0, 1, 64), ("b", 0, 10**12, 0), ("b", 1, 10, 2 * 10**12)], "q_source string, q_shard int, cell_size long, owed long")
    got = {(r[0], r[1]): r[2] for r in mixing.within_room(cells, 3).select("q_source", "q_shard", "owed").collect()}
    assert sum(v for k, v in got.items() if k[0] == "a") == 704 and got["a", 0] == 30 and 0 < got["a", 1] <= 30
    assert got[None, 0] == 3 and got["b", 0] + got["b", 1] == 2 * 10**12


def test_mix_of_repeated_rows_keeps_to_its_plan(spark, documents):
    rows = [(1, prose(1, 200), "a")] * 5 + [(2, prose(2, 300), "a"), (2, prose(2, 300), "b"), (None, prose(3, 150), "b"), (None, prose(3, 150), "b"), (3, "", "a"), (4, None, None)]
    docs = documents(rows, clashes=True)
    plan = mixing.mix(docs).toPandas()
    mixed = mixing.mixed_documents(docs)
    assert mixed.columns == docs.columns
    got = mixed.select("source", word_count(mixed["text"]).alias("w")).toPandas().groupby("source")["w"].sum()
    want = plan.groupby("source")["taken"].sum()
    assert got.to_dict() == {k: v for k, v in want.to_dict().items() if v}


def test_long_texts_lie_in_groups_of_bounded_bytes(spark, documents):
    rows = [(i, prose(i, 400)) for i in range(40)]
    total = sum(len(r[1].encode()) for r in rows)
    pieces = packing.pack(documents(rows), VOCABULARY, group_bytes=total // 8 + 1).toPandas()
    groups = pieces["sequence_id"].to_numpy() >> 36
    assert 4 <= len(set(groups)) <= 8
    assert pieces.groupby("doc_id")["length"].sum().equals(pieces.groupby("doc_id")["doc_tokens"].first())


def test_the_fast_encoder_gives_the_file_s_ids(spark, sf):
    """On all documents and on random text of all planes."""
    from tokenizers import Tokenizer

    tokenizer, fast = Tokenizer.from_file(VOCABULARY), packing.encoder(VOCABULARY)
    rng = np.random.default_rng(0)
    planes = [(0, 0x7F), (0, 0x2FF), (0x370, 0x5FF), (0x2000, 0x206F), (0x3000, 0x30FF), (0x4E00, 0x9FFF), (0x1F300, 0x1FAFF)]
    texts = [r["text"] or "" for r in spark.read.parquet(f"{sf}/documents.parquet").select("text").collect()]
    for _ in range(3000):
        lo, hi = planes[rng.integers(len(planes))]
        texts.append("".join(chr(c) for c in rng.integers(lo, hi, rng.integers(0, 40))) + " " + "".join(chr(c) for c in rng.integers(32, 127, rng.integers(0, 20))))
    for text, ids in zip(texts, fast(texts), strict=True):
        assert ids.tolist() == tokenizer.encode(text, add_special_tokens=False).ids
