"""The ten operators against brute force, on planted cases, and on hard rows."""

import json
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from lockstride.llm import (bpe, decontaminate, edit, fertility, line_dedup, near_dup, shard_balance, simhash, token_store, tool_chat, toxicity,
                            url_templates)
from lockstride.llm.support import components

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"
VOC = [a + b + c for a in ("ka", "mo", "ri", "te", "zu", "pel") for b in ("n", "st", "r", "lo") for c in ("a", "ed", "ing", "or", "um")]


def sentence(r, n):
    return " ".join(r.choice(VOC) for _ in range(n))


def table(spark, texts, extra=False):
    rows = [(i, t, "en", "s", len(t or "")) for i, t in enumerate(texts)]
    df = spark.createDataFrame(rows, DOCS)
    for c in ("score", "__gone", "group_id", "k0", "__id", "token_ids") if extra else ():
        df = df.withColumn(c, F.lit("clash"))
    return df


HARD = [None, "", "   ", "\n\n", "!!!", "a", "Ünïcode ß İ 漢字 😀", "x\x00y", "word " * 30_000, "same text here now", "same text here now"]


# byte-level BPE and the token store -----------------------------------------------------

def reference_tokens(texts):
    import tiktoken

    pat = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
    t = tiktoken.Encoding("t", pat_str=pat, mergeable_ranks=bpe.load_ranks(bpe.VOCAB), special_tokens={})
    return [t.encode_ordinary(x) for x in texts]


def test_slices_and_merging_equal_the_pattern():
    r = random.Random(5)
    al = "ab'sstmdrevll  \n\t1٣é!?—'’ 　😀Ⅷ"
    texts = ["".join(r.choice(al) for _ in range(r.randint(0, 50))) for _ in range(3000)] + ["'s'll've", "I'll've", " 's", "''s", "a\n\n 'll"]
    enc = bpe.Encoder()
    ids, tb, *_ = enc.encode(texts)
    assert [ids[a:b].tolist() for a, b in zip(tb, tb[1:])] == reference_tokens(texts)
    assert all(bpe.pair_merge(w.encode(), enc.ranks) == enc.cache.merge(w.encode()) for w in ("hello", " größer", "naïveté", "😀😀"))


def test_a_batch_looks_up_each_distinct_slice_once(monkeypatch):
    texts = ["ab ab ab\nab", "größe 漢字 😀 größe", "", "x\ud800y ab", " ab" * 500, "😀" * 40]
    joined = "\n".join(texts) + "\n"
    starts = bpe.slice_starts(joined, np.cumsum([len(t) + 1 for t in texts]) - 1)
    cuts = [joined[a:b].replace("\ud800", "?") for a, b in zip(starts, [*starts[1:], len(joined)])]
    pieces, place = bpe.distinct_slices(joined, starts)
    assert [pieces[i] for i in place] == cuts and len(pieces) == len(set(cuts)) < len(cuts) / 10
    enc, asked = bpe.Encoder(), []
    monkeypatch.setattr(enc.cache, "merge", lambda b, merge=enc.cache.merge: asked.append(b) or merge(b))
    want = reference_tokens([t.replace("\ud800", "?") for t in texts])
    for _ in range(2):  # the second time all slices are known
        ids, tb, *_ = enc.encode(texts)
        assert [ids[a:b].tolist() for a, b in zip(tb, tb[1:])] == want and sorted(asked) == sorted({c.encode() for c in cuts})
    enc.cache.drop()
    assert enc.cache["ab"] == 0 and enc.cache.rows([" ab", "ab", "x"]).tolist() == [1, 0, 2] and list(enc.cache.size) == [1, 1, 1]
    enc.cache.drop()
    assert len(enc.encode([""])[0]) == 0


def test_scan_is_the_sequential_automaton():
    r = np.random.default_rng(1)
    for n in (0, 1, 255, 256, 257, 40_000):
        sym = r.integers(0, 12, n).astype(np.uint8)
        s, want = bpe.S0, []
        for y in sym:
            s = bpe._step(s, int(y))
            want.append(s)
        assert bpe.scan_states(sym).tolist() == want


def test_bpe_round_trip_and_hard_rows(spark):
    docs = table(spark, HARD, extra=True)
    out = {r["doc_id"]: r for r in bpe.encode(docs).collect()}
    assert out[0]["token_ids"] is None and out[0]["round_trip"] is None and out[1]["token_ids"] == [] and len(out) == len(HARD)
    assert all(r["round_trip"] for i, r in out.items() if i)
    back = {r["doc_id"]: r["text"] for r in bpe.decode(bpe.encode(docs)).collect()}
    assert [back[i] for i in range(len(HARD))] == HARD
    for i, t in enumerate(HARD):  # offsets cut the text into slices
        if t:
            st = out[i]["slice_starts"]
            assert "".join(t[a:b] for a, b in zip(st, [*st[1:], len(t)])) == t
    assert bpe.encode(docs.limit(0)).count() == 0


def test_token_store_reads_back(spark, tmp_path):
    r = random.Random(2)
    texts = HARD + [sentence(r, 200) for _ in range(60)]
    path = str(tmp_path / "store")
    frames, content = token_store.token_store(table(spark, texts, extra=True), path=path)
    got = {x["doc_id"]: x["token_ids"] for x in token_store.read_tokens(frames, content).collect()}
    want = reference_tokens([t or "" for t in texts])
    assert all(got[i] == (None if t is None else want[i]) for i, t in enumerate(texts))
    rows = frames.where("frame is not null").orderBy("pack", "offset").collect()
    for a, b in zip(rows, rows[1:]):
        assert b["pack"] != a["pack"] or b["offset"] == a["offset"] + a["length"]
    # the frames lie where the index says, in files that hold nothing else
    for pack in {r["pack"] for r in rows}:
        own = [r for r in rows if r["pack"] == pack]
        assert (tmp_path / "store" / "packs" / token_store.pack_name(pack)).read_bytes() == b"".join(bytes(r["frame"]) for r in own)
    assert {p.name for p in (tmp_path / "store" / "packs").iterdir()} == {token_store.pack_name(r["pack"]) for r in frames.collect()}
    assert token_store.read_document(spark, path, 15) == want[15]
    assert token_store.read_document(spark, path, -1) is None and token_store.read_document(spark, path, 0) is None
    # ids wider than two bytes
    big = spark.createDataFrame([(1, 3, np.array([7, 70_000, 1 << 20], dtype="<u4").tobytes()), (2, None, None)], "doc_id bigint, n_tokens int, raw binary")
    token_store.write_packs(big, content, 4, str(tmp_path / "wide"))
    assert token_store.read_document(spark, str(tmp_path / "wide"), 1) == [7, 70_000, 1 << 20]
    assert {r["doc_id"]: r["token_ids"] for r in token_store.read_tokens(token_store.read_frames(spark, str(tmp_path / "wide")), content, id_bytes=4).collect()} == {1: [7, 70_000, 1 << 20], 2: None}
    with pytest.raises(Exception, match="another dictionary"):
        token_store.read_tokens(frames, b"other").collect()
    assert token_store.token_store(table(spark, []))[0].count() == 0


def test_partial_dictionaries_merge_in_a_tree(spark):
    parts = spark.createDataFrame([(bytes([i]) * 2000,) for i in range(9)], "partial binary")
    assert 0 < len(token_store.merge_partials(parts, fan_in=2)) <= token_store.DICT_BYTES
    few = [bytes([i]) * 300 for i in range(5)]
    raw = token_store.train(few, 1000)
    assert len(raw) <= 1000 and all(bytes([i]) in raw for i in range(5)) and token_store.train(few, 10_000) == b"".join(few) and token_store.train([], 10) == b""


# SimHash ------------------------------------------------------------------------------------

def test_near_pairs_equal_brute_force(spark):
    r = random.Random(3)
    base = [(r.getrandbits(64), r.getrandbits(64)) for _ in range(60)]
    rows = list(base)
    for f in base:
        for d in (1, 7, 14, 20, 21, 30):
            x = f[0] | f[1] << 64
            for b in r.sample(range(128), d):
                x ^= 1 << b
            rows.append((x & (1 << 64) - 1, x >> 64))
    signed = [(i, a - (1 << 64) if a >> 63 else a, b - (1 << 64) if b >> 63 else b) for i, (a, b) in enumerate(rows)]
    want = {(i, j): d for i in range(len(rows)) for j in range(i + 1, len(rows))
            if (d := ((rows[i][0] ^ rows[j][0]).bit_count() + (rows[i][1] ^ rows[j][1]).bit_count())) <= 20}
    df = spark.createDataFrame(signed, "id int, f0 bigint, f1 bigint")
    for segments in (7, 10):
        got = {(x["a"], x["b"]): x["distance"] for x in near_dup.near_pairs(df, 20, segments).collect()}
        assert got == want


def near_texts(r):
    many = ["".join(r.choice("abcdefghijklmnop") for _ in range(7)) for _ in range(4000)]
    a = [" ".join(r.choice(many) for _ in range(150)) for _ in range(12)]
    edited = []
    for t in a[:6]:
        w = t.split()
        for k in r.sample(range(150), 5):
            w[k] = "qux" + str(k)
        edited.append(" ".join(w).upper())
    return a + edited + a[6:9]


def test_near_duplicates_on_planted_copies(spark):
    texts = near_texts(random.Random(4))
    got = {r["doc_id"]: r for r in near_dup.near_duplicates(table(spark, texts, extra=True)).collect()}
    prints = {r["id"]: (r["f0"], r["f1"]) for r in near_dup.fingerprint(table(spark, texts)).collect()}

    def dist(i, j):
        return sum(((x ^ y) & (1 << 64) - 1).bit_count() for x, y in zip(prints[i], prints[j]))

    root = list(range(len(texts)))
    for i in root:
        for j in range(i):
            if dist(i, j) <= near_dup.RADIUS:
                lo, hi = sorted((root[i], root[j]))
                root = [lo if x == hi else x for x in root]
    assert [got[i]["group_id"] for i in range(len(texts))] == root
    assert got[12]["group_id"] == 0 and not got[12]["keep"] and got[9]["group_size"] == 1
    kept = near_dup.drop_near_duplicates(table(spark, texts, extra=True))
    assert kept.count() == len(set(root)) and kept.columns == table(spark, [], extra=True).columns


def test_near_duplicates_hard_rows(spark):
    df = table(spark, HARD).unionByName(spark.createDataFrame([(None, "same text here now", None, None, None)], DOCS))
    got = {r["doc_id"]: r for r in near_dup.near_duplicates(df).collect()}
    assert len(got) == len(HARD) + 1 and got[10]["group_id"] == 9 and not got[10]["keep"]
    assert all(got[i]["keep"] for i in (0, 1, 2, 3, None))
    assert near_dup.near_duplicates(table(spark, [])).count() == 0


def test_components(spark):
    e = [(1, 2), (2, 3), (9, 8), (5, 5), (None, 1)] + [(100 + i, 101 + i) for i in range(9)]
    got = {r["id"]: r["root"] for r in components(spark.createDataFrame(e, "a bigint, b bigint")).collect()}
    assert got == {1: 1, 2: 1, 3: 1, 8: 8, 9: 8} | {100 + i: 100 for i in range(10)}
    assert components(spark.createDataFrame([], "a bigint, b bigint")).count() == 0


def test_word_hash_depends_on_the_word_only():
    no, a, n, h = simhash.words(["Alpha beta, ALPHA", "", "beta"])
    assert no.tolist() == [0, 0, 0, 2] and h[0] == h[2] and h[1] == h[3] and h[0] != h[1] and n.tolist() == [5, 4, 5, 4]


# lines ------------------------------------------------------------------------------------

def levenshtein(a, b):
    p = list(range(len(b) + 1))
    for i, c in enumerate(a, 1):
        q = [i]
        for j, d in enumerate(b, 1):
            q.append(min(p[j] + 1, q[-1] + 1, p[j - 1] + (c != d)))
        p = q
    return p[-1]


def test_edit_distance_in_bulk():
    r = random.Random(6)
    us, vs, most = [], [], []
    for _ in range(800):
        a = [r.choice("abcé  ") for _ in range(r.randint(0, 70))]
        b = list(a)
        for _ in range(r.randint(0, 12)):
            k = r.randint(0, len(b))
            b[k:k + r.randint(0, 2)] = r.choice(["", "z", "ab", " "])
        us.append("".join(a))
        vs.append("".join(b))
        most.append(r.randint(0, 9))
    assert edit.within(us, vs, np.array(most)).tolist() == [levenshtein(a, b) <= m for a, b, m in zip(us, vs, most)]
    assert edit.within([], [], np.array([], dtype=int)).tolist() == [] and edit.within(["", "ab"], ["", ""], np.array([0, 1])).tolist() == [True, False]


@pytest.mark.parametrize("length,bound", [(400, 20), (900, 45), (1800, 90), (3200, 160)])
def test_distances_of_long_lines(length, bound):
    r = random.Random(length)
    us, vs, most = [], [], []
    for k in range(12):
        a = [r.choice("abcdeéß漢 ") for _ in range(length)]
        b = list(a)
        for _ in range(r.randint(bound // 2, bound)):
            p = r.randrange(len(b))
            b[p:p + r.randint(0, 2)] = r.choice(["", "z", "a"])
        us.append("".join(a))
        vs.append("".join(b))
        most.append(bound)
    want = [levenshtein(a, b) <= m for a, b, m in zip(us, vs, most)]
    assert edit.within(us, vs, np.array(most)).tolist() == want and any(want)
    # many at once take the other way
    assert edit.within(us * 8, vs * 8, np.array(most * 8)).tolist() == want * 8


def test_letter_gap_never_exceeds_what_edits_can_do():
    r = random.Random(3)
    letters = lambda t: [line_dedup.Lines([t]).letters(half) for half in (0, 1)]
    for _ in range(300):
        n = r.randint(10, 900)
        a = "".join(r.choice("abcdefghij klmnop") for _ in range(n))
        b, t = list(a), r.randint(0, 60)
        for _ in range(t):
            p = r.randrange(max(1, len(b)))
            b[p:p + r.randint(0, 1)] = r.choice(["", "x", "k"])
        p, q = letters(a), letters("".join(b))
        assert line_dedup.could_be_near(p, q, np.array([t])).all()
    p, q = letters("aaaa bbbb cccc"), letters("dddd eeee ffff")
    assert not line_dedup.could_be_near(p, q, np.array([2])).any()


def test_blocks_leave_one_alone():
    r = np.random.default_rng(4)
    for t in (1, 2, 3, 7, 17, 40, 41, 90, 300):
        s = int(line_dedup.blocks_needed(np.array([t]))[0])
        alone = np.mean([len(np.unique(r.integers(0, s, t))) < s for _ in range(3000)])
        assert alone >= 0.88 and (t > 3 or s == t + 1)


def test_candidates_hold_every_pair_of_few_changed_words():
    """Word changes fewer than the blocks: every pair must share a block, whatever the places."""
    r = random.Random(12)
    for _ in range(300):
        w = sentence(r, r.randint(4, 70)).split()
        length = len(" ".join(w))
        t = int(0.05 * length + 1e-9)
        few = min(int(line_dedup.blocks_needed(np.array([t]))[0]) - 1, t, len(w) - 1)
        if few < 1:
            continue
        v = list(w)
        for k in r.sample(range(len(w)), few):
            v[k] = v[k][:-1] + "q"
        keys = []
        for text in (" ".join(w), " ".join(v)):
            x = line_dedup.Lines([text])
            keys.append(set((line_dedup.block_keys(x.h, x.rank, x.begin, x.count, x.length, 0.95)[1] >> line_dedup.LENGTH_BITS).tolist()))
        assert keys[0] & keys[1]


def test_fuzzy_lines_against_brute_force(spark):
    r = random.Random(7)
    lines = [sentence(r, r.randint(30, 60)) for _ in range(60)]
    for t in lines[:40]:
        w = t.split()
        w[r.randrange(len(w))] = "zzyzx"
        lines.append(" ".join(w).title() + ".")
    r.shuffle(lines)
    texts = ["\n".join(lines[i:i + 5]) for i in range(0, 100, 5)] + ["ok then\n" + lines[0] + "\n\nok then", "ok then"]
    docs = table(spark, texts, extra=True)
    got = {(x["doc"], x["line"]): x for x in line_dedup.line_groups(docs).collect()}
    import re

    where = [(d, k, " ".join(re.findall(r"\w+", x.lower()))) for d, t in enumerate(texts) for k, x in enumerate(t.split("\n")) if len(x.split()) >= 3]
    pairs = {(i, j) for i in range(len(where)) for j in range(i) if levenshtein(where[i][2], where[j][2]) <= 0.05 * max(len(where[i][2]), len(where[j][2]))}
    found = sum(where[i][:2] in got and where[j][:2] in got and (got[where[i][:2]]["first_doc"], got[where[i][:2]]["first_line"]) == (got[where[j][:2]]["first_doc"], got[where[j][:2]]["first_line"]) for i, j in pairs)
    assert len(pairs) >= 30 and found >= 0.9 * len(pairs)
    truly = {where[i][:2] for p in pairs for i in p}
    assert set(got) <= truly  # nothing is grouped that brute force keeps apart
    out = {x["doc_id"]: x["text"] for x in line_dedup.dedup_lines(docs, length_col="n_chars").collect()}
    assert out[21] == "ok then" and out[20].count("ok then") == 2 and lines[0] not in out[20]


@pytest.mark.parametrize("edits", [1, 2])
def test_short_lines_meet_their_near_copies(spark, edits):
    r = random.Random(20 + edits)
    letters = "abcdefghijklmnopqrstuvwxyz"
    pairs = []
    while len(pairs) < 170:
        words = ["".join(r.choice(letters) for _ in range(r.randint(3, 9))) for _ in range(4 + len(pairs) // 10)]
        other = list(words)
        for k in r.sample(range(len(words)), edits):
            at = r.randrange(len(other[k]) - 1)
            other[k] = r.choice([other[k][:at] + "é" + other[k][at + 1:], other[k][:at] + other[k][at + 1:], other[k][:at] + "é" + other[k][at:], other[k][:at + 1] + " " + other[k][at + 1:]])
        a, b = " ".join(words), " ".join(other)
        if levenshtein(a, b) <= 0.05 * max(len(a), len(b)):
            pairs.append((a, b))
        elif len(words) * 6 < 20 * edits:
            pairs.append(None)  # too short for so many edits
    texts = [t for p in pairs if p for t in p]
    got = {x["doc"]: x["first_doc"] for x in line_dedup.line_groups(table(spark, texts)).collect()}
    found = [got.get(i) == i and got.get(i + 1) == i for i in range(0, len(texts), 2)]
    assert len(found) >= 100 and sum(found) >= 0.97 * len(found)


def crowd_lines(r, n):
    """n lines of one block and more: variants of few lines with letters changed, and lines that share their first words only."""
    bases = [sentence(r, 24) for _ in range(4)]
    lines = set()
    while len(lines) < n:
        words = r.choice(bases).split()
        for k in r.sample(range(8, len(words)), r.randint(0, 4)):
            words[k] = words[k][:-1] + r.choice("qxyz")
        lines.add(" ".join(bases[0].split()[:8] + (words[8:] if r.random() < 0.9 else sentence(r, 16).split())))
    return sorted(lines)


def near_roots(lines):
    """Per line the first of its group, by all pairs; edit.within is held against brute force above. And the number of near pairs."""
    n = len(lines)
    every = [(i, j) for i in range(n) for j in range(i)]
    us, vs = ([lines[p[k]] for p in every] for k in (0, 1))
    most = line_dedup.edits([max(len(u), len(v)) for u, v in zip(us, vs)], 0.95)
    near = [p for p, ok in zip(every, edit.within(us, vs, most).tolist()) if ok]
    return roots(n, near), len(near)


def roots(n, pairs):
    own = list(range(n))
    for i, j in pairs:
        a, b = own[i], own[j]
        own = [min(a, b) if x in (a, b) else x for x in own]
    return own


def test_crowds_are_connected_as_by_all_pairs(monkeypatch):
    r = random.Random(31)
    lines = crowd_lines(r, 150)
    want, near = near_roots(lines)
    assert 6 < len(set(want)) < 60 and near > 1000
    x = line_dedup.Lines(lines)
    for most in (1, 200, line_dedup.CROWD_PAIRS):
        monkeypatch.setattr(line_dedup, "CROWD_PAIRS", most)
        whole = lines, (x.letters(0), x.letters(1)), x.length, [np.zeros(0, np.int64)] * 150
        # a second block holds the even lines only; their pairs are left to the first
        even = lines[::2], tuple(c[::2] for c in whole[1]), x.length[::2], [np.array([7])] * 75
        (i, j), (p, q) = line_dedup.connected([whole, even], 0.95)
        assert roots(150, zip(i.tolist(), j.tolist())) == want and len(i) == 150 - len(set(want)) and not len(p) and not len(q)
        even = *even[:3], [np.array([k, 50 + k % 2]) for k in range(75)]
        (i, j), (p, q) = line_dedup.connected([even, whole], 0.95)
        assert roots(150, zip(p.tolist(), q.tolist())) == want and 0 < len(i) < 75
    assert line_dedup.connected([], 0.95) == []


def test_rows_of_crowded_blocks_grow_with_their_lines(spark):
    """Pairs would grow with the square of the lines, and with the square of the copies that tasks don't see."""
    r = random.Random(32)
    lines = crowd_lines(r, 300)
    docs = table(spark, ["\n".join(lines[i:i + 10]) for i in range(0, 300, 10)] * 3).repartition(6)
    packed = line_dedup.blocks(docs, "doc_id", "text", 3, 0.95)
    paired, met = (line_dedup.candidates(packed, crowd=most).cache() for most in (1 << 30, line_dedup.CROWD))
    assert met.where("crowded").count() > 300 and met.count() < 30 * 300 < paired.count() and not paired.where("crowded").count()
    # no link is lost: what blocks hold in one way or the other is the same
    sides = met.where("crowded").groupBy("a").agg(F.collect_set("b")).collect()
    pairs = {(x["a"], x["b"]) for x in met.where("not crowded").collect()} | {(min(p, q), max(p, q)) for _, own in sides for p in own for q in own if p != q}
    assert {(x["a"], x["b"]) for x in paired.collect()} <= pairs
    groups = {(x["doc"], x["line"]): (x["first_doc"], x["first_line"]) for x in line_dedup.line_groups(docs).collect()}
    paired.unpersist(), met.unpersist()
    want, _ = near_roots(lines)
    assert [groups[i // 10, i % 10] for i in range(300)] == [(k // 10, k % 10) for k in want] and len(groups) == 900


def test_dedup_lines_hard_rows(spark):
    texts = HARD + ["one two three four\none two three four", "one two three four"]
    df = table(spark, texts, extra=True)
    out = {r["doc_id"]: r["text"] for r in line_dedup.dedup_lines(df).collect()}
    assert out[11] == "one two three four" and 12 not in out and 10 not in out and out[9] == "same text here now"
    assert out[0] is None and out[1] == "" and out[4] == "!!!" and out[8] == texts[8]
    assert line_dedup.line_groups(table(spark, [])).count() == 0


# URLs ---------------------------------------------------------------------------------------

def test_url_templates_reject_bad_branches(spark):
    pages, labels = [], []
    for i in range(200):
        bad = i % 2 == 0
        pages.append((i, f"https://h.example.com/{'spam' if bad else 'news'}/{i}.html?b=1&a=2#x", None))
        labels.append((i, 0 if bad else 1, 0))
    pages += [(900, None, None), (901, "", None), (902, "not a url", None), (903, "http://h.example.com/spam/7777?a=1&b=2", None)]
    p = spark.createDataFrame(pages, "page_id bigint, url string, html string").withColumn("host", F.lit("clash"))
    out = {r["page_id"]: r for r in url_templates.url_filter(p, spark.createDataFrame(labels, "doc_id bigint, quality int, toxic int")).collect()}
    assert len(out) == len(pages)
    assert out[0]["template"] == "/spam/*/?a&b" and not out[0]["keep"] and out[1]["keep"] and out[1]["template"] == "/news/*/?a&b"
    assert out[900]["keep"] and out[900]["host"] == "" and out[901]["template"] is None
    # rows that share an id are judged by their own URL; a very deep one has a wildcard tail
    deep = "http://h.example.com/" + "/".join(f"s{k}" for k in range(300))
    twice = spark.createDataFrame([(0, "http://h.example.com/news/5.html", None), (0, "http://h.example.com/spam/6.html", None), (1, deep, None)], "page_id bigint, url string, html string").withColumn("host", F.lit("clash"))
    more = [r for r in url_templates.url_filter(p.unionByName(twice), spark.createDataFrame(labels, "doc_id bigint, quality int, toxic int")).collect() if r["page_id"] in (0, 1)]
    assert len(more) == 5 and {r["template"].split("/")[1] for r in more} >= {"spam", "news"} and any(r["template"].endswith("/**") for r in more)
    empty = spark.createDataFrame([], "doc_id bigint, quality int, toxic int")
    assert {r["keep"] for r in url_templates.url_filter(p, empty).collect()} == {True}
    assert url_templates.url_filter(p.limit(0), empty).count() == 0


# chat -----------------------------------------------------------------------------------------

def test_tool_calls_are_linked_ordered_and_checked(spark):
    call = lambda i, name, args, after=(): {"id": i, "name": name, "arguments": json.dumps(args), "after": list(after)}
    schemas = {"add": {"a": ("integer", True), "b": ("number", False)}}
    turns = [
        (1, 0, "user", "go"),
        (1, 1, "assistant", json.dumps({"tool_calls": [call("c", "add", {"b": 1, "a": 2}, ["b"]), call("b", "add", {"a": True}), call("a", "nope", {})]})),
        (1, 2, "tool", json.dumps({"tool_call_id": "c", "content": "é"})), (1, 3, "tool", json.dumps({"tool_call_id": "zz", "content": "?"})),
        (1, 4, "tool", json.dumps({"tool_call_id": "c", "content": "again"})),
        (2, 0, "assistant", json.dumps({"tool_calls": [call("x", "add", {"a": 1}, ["y"]), call("y", "add", {"a": 1}, ["x"]), call("z", "add", {"a": 1}, ["gone"])]})),
        (3, 0, "user", None), (None, 0, "assistant", "hi"),
    ]
    df = spark.createDataFrame(turns, "conv_id bigint, turn bigint, role string, text string").withColumn("json", F.lit("clash"))
    got = {r["conv_id"]: r for r in tool_chat.format_conversations(df, schemas=schemas, source="markup").collect()}
    one = json.loads(got[1]["json"])
    assert [c["id"] for c in one["calls"]] == ["b", "c", "a"] and [c["status"] for c in one["calls"]] == ["bad_arguments", "ok", "unknown_tool"]
    assert one["calls"][1]["result"] == "é" and one["orphans"] == ["zz"] and one["duplicates"] == 1
    assert '"arguments":{"a":2,"b":1}' in got[1]["json"]
    assert [c["status"] for c in json.loads(got[2]["json"])["calls"]] == ["missing_dependency", "cycle", "cycle"]
    assert set(got) == {1, 2, 3, None} and got[3]["n_calls"] == 0
    ex = {r["conv_id"]: r for r in tool_chat.format_conversations(df).collect()}
    assert ex[1]["n_calls"] == 1 and ex[1]["n_linked"] == 1 and json.loads(ex[3]["json"])["calls"][0]["status"] == "no_result"
    assert tool_chat.format_conversations(df.limit(0)).count() == 0


# sharding -------------------------------------------------------------------------------------

def test_shards_stay_even_and_cut_falls(spark):
    r = random.Random(8)
    texts = []
    for _ in range(40):
        common = [sentence(r, 8) for _ in range(3)]
        texts += ["\n".join([*r.sample(common, 2), sentence(r, 6)]) for _ in range(5)]
    r.shuffle(texts)
    docs = table(spark, texts + [None, "", "alone here now"], extra=True)
    out = shard_balance.shard_documents(docs, shards=4).collect()
    size = np.bincount([x["shard"] for x in out], minlength=4)
    first = np.bincount([x["first_shard"] for x in out], minlength=4)
    assert first.max() - first.min() <= 1 and size.max() <= int(1.05 * len(out) / 4) + 1 and len(out) == 203

    def cut(col):
        part = {x["doc_id"]: x[col] for x in out}
        hubs = {}
        for i, t in enumerate(texts):
            for line in set(t.split("\n")):
                hubs.setdefault(line, []).append(i)
        return sum(sum(part[a] != part[b] for k, a in enumerate(m) for b in m[:k]) / (len(m) - 1) for m in hubs.values() if len(m) > 1)

    assert cut("shard") < 0.7 * cut("first_shard")
    link = shard_balance.links(docs, "doc_id", "text", 3)
    parts = spark.createDataFrame([(x["doc_id"], x["first_shard"]) for x in out], "doc bigint, part int")
    assert shard_balance.cut_weight(link, parts) == pytest.approx(cut("first_shard"))
    assert shard_balance.shard_documents(table(spark, [])).count() == 0


def test_moves_equal_brute_force(spark):
    """Rounds replayed in plain Python from the same start: gains, quotas, order of the movers."""
    import math

    r = random.Random(31)
    texts = []
    for _ in range(24):
        common = [sentence(r, 8) for _ in range(4)]
        texts += ["\n".join(r.sample(common, 3)) for _ in range(4)]
    texts += ["\n".join(r.sample(texts, 2)) for _ in range(20)]
    docs, shards = table(spark, texts), 3
    got = {x["doc_id"]: x for x in shard_balance.shard_documents(docs, shards=shards).collect()}
    h = {x["id"]: x["h"] for x in spark.range(len(texts)).select("id", shard_balance.tie(F.col("id")).alias("h")).collect()}
    hubs = {}
    for i, t in enumerate(texts):
        for line in set(t.split("\n")):
            hubs.setdefault(line, set()).add(i)
    hubs = [m for m in hubs.values() if len(m) > 1]
    part = {i: got[i]["first_shard"] for i in got}
    capacity = int(1.05 * len(texts) / shards) + 1

    def cut(p):
        return sum(sum(p[a] != p[b] for a in m for b in m if a < b) / (len(m) - 1) for m in hubs)

    for _ in range(shard_balance.ROUNDS):
        pull = {i: [0.0] * shards for m in hubs for i in m}
        for m in hubs:
            for a in m:
                for b in m - {a}:
                    pull[a][part[b]] += 1 / (len(m) - 1)
        moves = {}
        for i, p in pull.items():
            best = max(range(shards), key=lambda s: (round(p[s], 9), -s))
            gain = round(p[best], 9) - round(p[part[i]], 9)
            if gain > 0:
                moves.setdefault((part[i], best), []).append((-math.floor(math.log2(gain) * 64 + 0.0137), h[i] % 2147483647 * 48271 % 2147483647 % (1 << 30), h[i], i))
        quota = {k: min(len(v), len(moves.get(k[::-1], ()))) for k, v in moves.items()}
        for dst in range(shards):
            room = capacity - sum(p == dst for p in part.values())
            left = {k: len(v) - quota[k] for k, v in moves.items() if k[1] == dst and len(v) > quota[k]}
            total = sum(left.values())
            for k, n in sorted(left.items()):
                quota[k] += min(n, room * n // total) if room > 0 else 0
        new = dict(part)
        for k, v in moves.items():
            for x in sorted(v)[:quota[k]]:
                new[x[3]] = k[1]
        if cut(new) >= cut(part) - 1e-9:
            break
        part = new
    assert part != {i: got[i]["first_shard"] for i in got} and {i: got[i]["shard"] for i in got} == part


def test_repeated_rows_give_a_row_each(spark):
    r = random.Random(5)
    common = [sentence(r, 8) for _ in range(3)]
    texts = ["\n".join([*common, sentence(r, 5)]) for _ in range(6)]
    rows = [(i, t, "en", "s", len(t)) for i, t in enumerate(texts)]
    docs = spark.createDataFrame(rows + [rows[0], rows[0], (1, "another text altogether under one id", "en", "s", 3), (None, "no id", "en", "s", 5), (None, "no id", "en", "s", 5)], DOCS)
    n = len(rows) + 5
    for out in (shard_balance.shard_documents(docs, shards=2), near_dup.near_duplicates(docs), fertility.fertility(docs), bpe.encode(docs)):
        assert out.count() == n
    shards = shard_balance.shard_documents(docs, shards=2).collect()
    assert all(len({x["shard"] for x in shards if x["doc_id"] == i}) == 1 for i in range(6)) and {x["shard"] for x in shards if x["doc_id"] is None} == {None}
    assert all(len({x["keep"] for x in near_dup.near_duplicates(docs).collect() if x["doc_id"] == i}) == 1 for i in range(6))


# toxicity -------------------------------------------------------------------------------------

def toxic_corpus():
    r = random.Random(9)
    bad = ["grobnak", "vilestum", "snorpig", "dratfool"]
    texts, labels = [], []
    for i in range(400):
        t = sentence(r, 40).split()
        y = int(i % 5 == 0)
        if y:
            for _ in range(3):
                t.insert(r.randrange(len(t)), r.choice(bad))
        texts.append(" ".join(t))
        labels.append((i, 1, y))
    hidden = ["some text gr0bnak there", "a v i l e s t u m in the open", "sn00rp1g kaning", "most ddddratfoool ones", "mona g.r.o.b.n.a.k", "vi1e$tum"]
    clean = ["kana 100 2x4 ok", "a b c d e f", "wooow kana!!!", sentence(r, 30)]
    return texts, labels, hidden, clean


def test_toxicity_finds_plain_and_obfuscated_words(spark):
    texts, labels, hidden, clean = toxic_corpus()
    docs = table(spark, texts + hidden + clean + [None, ""], extra=True)
    lab = spark.createDataFrame(labels, "doc_id bigint, quality int, toxic int")
    out = {r["doc_id"]: r for r in toxicity.toxicity(docs, lab).collect()}
    n = len(texts)
    assert all(out[i]["toxic"] == bool(y) for i, _, y in labels)
    assert sum(out[n + k]["toxic"] for k in range(len(hidden))) >= 5
    assert not any(out[n + len(hidden) + k]["toxic"] for k in range(len(clean) + 2))
    kept = toxicity.drop_toxic(docs, lab)
    assert kept.columns == docs.columns and {r["doc_id"] for r in kept.select("doc_id").collect()} == {i for i, r in out.items() if not r["toxic"]}


def test_doubled_letters_and_pieces_are_restored(spark):
    texts, labels, _, _ = toxic_corpus()
    hidden = ["kana grobbnak there", "mona viile.stum", "kana gr.obnak mona", "mona sno-rpig", "kana drat fool", "mona g.r.o.b.nak", "kana v!le stum"]
    lab = spark.createDataFrame(labels, "doc_id bigint, quality int, toxic int")
    out = {r["doc_id"]: r for r in toxicity.toxicity(table(spark, texts + hidden), lab).collect()}
    assert sum(bool(out[len(texts) + k]["restored"]) for k in range(len(hidden))) >= 6
    assert not any(out[i]["toxic"] for i, _, y in labels if not y)


def test_restored_words_count_as_often_as_plain_ones(spark):
    texts, _, _, _ = toxic_corpus()
    docs = table(spark, [*texts, "mona gr0bnak kana gr0bnak", "mona grobnak kana gr0bnak", "mona grobnak kana grobnak"])
    got = toxicity.score(docs, {"grobnak": 1.5}, toxicity.trigram_counts(docs)).where(F.col("doc_id") >= len(texts)).collect()
    assert [x["score"] for x in sorted(got, key=lambda x: x["doc_id"])] == [3.0, 3.0, 3.0]


def test_toxicity_held_out_accuracy(spark):
    docs, lab = spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    fit = lab.where("doc_id % 3 <> 0")
    test = {r["doc_id"]: r["toxic"] for r in lab.where("doc_id % 3 = 0").collect()}
    got = {r["doc_id"]: r["toxic"] for r in toxicity.toxicity(docs, fit).collect()}
    assert sum(got[i] == bool(y) for i, y in test.items()) >= 0.93 * len(test)


def test_trigram_counts_cover_every_text(spark):
    c = toxicity.trigram_counts(table(spark, ["abab", "ab", None, "zz ab"]))
    a, b = (2 + toxicity.ALPHABET.index(x) for x in "ab")
    assert c.reshape(64, 64, 64)[0, a, b] == 3 and c.reshape(64, 64, 64)[a, b, a] == 1


def test_very_long_tokens_take_time_in_proportion(spark):
    import time

    r = random.Random(6)
    blob = "".join(r.choice("abcdefghijklmnopqrstuvwxyz0123456789+") for _ in range(1_000_000))
    began = time.perf_counter()
    found = toxicity.joined_spans(toxicity.spans(blob))
    assert len(found) == 1 and found[0][1] - found[0][0] > 999_000 and time.perf_counter() - began < 20
    dec = toxicity.Decoder(toxicity.trigram_costs(np.random.default_rng(1).integers(0, 50, 64 ** 3)))
    times = []
    for n in (20_000, 80_000):
        began = time.perf_counter()
        assert dec.decode(blob[:n])
        dec.decode("01" * (n // 8))
        times.append(time.perf_counter() - began)
    assert times[1] < 10 * times[0]
    texts, labels, _, _ = toxic_corpus()
    lab = spark.createDataFrame(labels, "doc_id bigint, quality int, toxic int")
    out = {x["doc_id"]: x for x in toxicity.toxicity(table(spark, [*texts, blob[:200_000], blob[:100_000] + " gr0bnak vilestum " + blob[:50_000]]), lab).collect()}
    assert not out[len(texts)]["toxic"] and "grobnak" in out[len(texts) + 1]["restored"]


def test_viterbi_is_the_best_path():
    import itertools

    rng = np.random.default_rng(0)
    costs = toxicity.trigram_costs(rng.integers(0, 50, 64 ** 3))
    dec = toxicity.Decoder(costs)
    for token in ("g0od", "b4d11", "sss", "a-b-c", "$1x"):
        best = None
        for path in itertools.product(*dec.lattice(token)):
            text, c = "".join(p for p, _ in path), sum(x for _, x in path)
            p = q = 0
            for ch in text:
                s = dec._sym(ch)
                if s or q:
                    c += float(costs[p, q, s])
                    p, q = q, s
            c += float(costs[p, q, 0])
            best = min(best or (c, text), (c, text))
        assert dec.decode(token) == best[1]


def test_toxicity_without_labels_keeps_all(spark):
    lab = spark.createDataFrame([(1, None, None), (None, 1, 1)], "doc_id bigint, quality int, toxic int")
    assert {r["toxic"] for r in toxicity.toxicity(table(spark, HARD), lab).collect()} == {False}
    assert toxicity.toxicity(table(spark, []), lab.limit(0)).count() == 0


# fertility ------------------------------------------------------------------------------------

def test_piece_encoding_equals_the_model():
    pe = fertility.piece_encoder()
    texts = ["", "a", " lead", "  two  spaces ", "x\n y  \n\nz", "\n", "\n x", "漢字 😀 ok", "tab\tx", "Ein Größe, naïve.", " ", "   ", "a\n"]
    ids, b = pe.encode(texts)
    assert [ids[i:j].tolist() for i, j in zip(b, b[1:])] == [pe.model.encode(t) for t in texts]


def test_a_batch_of_pieces_is_one_call_of_the_model(monkeypatch):
    pe, asked = fertility.PieceEncoder(fertility.PIECES), []
    model = pe.model

    class Spy:
        @staticmethod
        def encode(x, **kw):
            asked.append(x)
            return model.encode(x, **kw)

    monkeypatch.setattr(pe, "model", Spy)
    texts = ["one two two  two", "", " one\ntwo", "\n \n", "lone \ud800 half", "two one", "", " "]
    for _ in range(2):
        ids, b = pe.encode(texts)
        assert [ids[i:j].tolist() for i, j in zip(b, b[1:])] == [model.encode(t.replace("\ud800", "?")) for t in texts]
    # slices that were seen before are not encoded again
    assert len(asked) == 2 and len(asked[0]) == len(pe.cache) and asked[1] == []
    enc = bpe.encoder()
    assert enc.count([*texts, "kana's 12"]).tolist() == np.diff(enc.encode([*texts, "kana's 12"])[1]).tolist()


def test_fertility_bands(spark):
    r = random.Random(10)
    texts = [sentence(r, 60) for _ in range(80)] + ["Shti " * 60, "😀漢𝔘" * 40] + HARD
    out = {x["doc_id"]: x for x in fertility.fertility(table(spark, texts, extra=True)).collect()}
    assert all(out[i]["keep"] for i in range(80)) and not out[80]["keep"] and "entropy_share" in out[80]["failed"]
    assert out[82]["keep"] and out[82]["tokens"] is None and out[85]["chars_per_token"] is None and len(out) == len(texts)
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=fertility.PIECES)
    ids = sp.encode(texts[0])
    p = np.array([ids.count(i) for i in set(ids)]) / len(ids)
    assert out[0]["chars_per_piece"] == pytest.approx(len(texts[0]) / len(ids)) and out[0]["entropy_share"] == pytest.approx(-(p * np.log2(p)).sum() / np.log2(len(ids)))
    assert fertility.fertility(table(spark, [])).count() == 0


def test_thin_classes_fall_back_to_wider_bands(spark):
    r = random.Random(12)
    rows = [(i, sentence(r, 60), "en") for i in range(80)]
    rows += [(80, "Shti " * 900, "en"), (81, sentence(r, 100), "en"), (82, "Shti " * 60, "xx"), (83, sentence(r, 60), None)]
    out = {x["doc_id"]: x for x in fertility.fertility(spark.createDataFrame(rows, "doc_id bigint, text string, lang string")).collect()}
    # a class of its own in a known language, and languages with a single document
    assert "entropy_share" in out[80]["failed"] and "entropy_share" in out[82]["failed"]
    assert all(out[i]["keep"] for i in (*range(80), 81, 83)) and len(out) == 84


# decontamination --------------------------------------------------------------------------------

def test_wu_manber_equals_direct_search():
    r = random.Random(11)
    data = "".join(r.choice("ab ") for _ in range(20_000)).encode()
    pats = sorted({data[i:i + n] for i, n in ((r.randrange(19_000), r.randint(3, 14)) for _ in range(60))} | {b"aaaaaaaaaaaaaaaaaaaaaaab"})
    got = sorted(decontaminate.WuManber(pats).find(np.frombuffer(data, dtype=np.uint8), 512))
    assert got == sorted((i, k) for k, p in enumerate(pats) for i in range(len(data)) if data.startswith(p, i))


def test_leaks_against_brute_force(spark):
    r = random.Random(12)
    items = [sentence(r, r.randint(10, 20)) for _ in range(15)] + ["short item of five", "too short", None, ""]
    texts = [sentence(r, 80) for _ in range(40)]
    for k in range(15):
        w = texts[k].split()
        texts[k] = " ".join(w[:30]) + "\n" + items[k].upper().replace(" ", ",  ") + " " + " ".join(w[30:])
    texts += ["a short item of five things", "unshort item of five", items[0].rsplit(" ", 3)[0]] + HARD
    bench = spark.createDataFrame(list(enumerate(items)), "item_id bigint, text string")
    docs = table(spark, texts, extra=True)
    got = {(x["doc_id"], x["item_id"]): (x["windows_found"], x["windows"]) for x in decontaminate.find_leaks(docs, bench).collect()}
    import re

    norm = lambda t: re.sub(r"[\W_]+", " ", (t or "").lower()).strip()
    want = {}
    for d, t in enumerate(texts):
        for k, item in enumerate(items):
            w = norm(item).split()
            if len(w) >= 4:
                pats = {" ".join(w[i:i + 8]) for i in range(max(len(w) - 8, 0) + 1)}
                n = sum(f" {p} " in f" {norm(t)} " for p in pats)
                if n:
                    want[d, k] = (n, len(pats))
    assert got == want and len(want) >= 16
    small = {(x["doc_id"], x["item_id"]) for x in decontaminate.find_leaks(docs, bench, pattern_bytes=300).collect()}
    assert small == set(want)
    kept = decontaminate.drop_leaks(docs, bench)
    assert {x["doc_id"] for x in kept.select("doc_id").collect()} == set(range(len(texts))) - {d for d, _ in want} and kept.columns == docs.columns
    assert decontaminate.find_leaks(docs, bench.limit(0)).count() == 0 and decontaminate.find_leaks(docs.limit(0), bench).count() == 0


# pipeline -------------------------------------------------------------------------------------

def test_pipeline_stages_decide_and_keep_columns(spark, tmp_path):
    texts, labels, hidden, _ = toxic_corpus()
    r = random.Random(13)
    VOC2 = ["".join(r.choice("abcdefghijklmnop") for _ in range(7)) for _ in range(4000)]
    fresh = lambda n: " ".join(r.choice(VOC2) for _ in range(n))
    clean = [fresh(80) for _ in range(12)]
    item = fresh(14)
    passage = fresh(55)
    planted = {"copy": clean[0], "near": " ".join(w if k % 30 else "edited" for k, w in enumerate(clean[1].split())), "leak": fresh(40) + " " + item,
               "toxic": fresh(30) + " grobnak " + fresh(10), "passage1": fresh(60) + "\n" + passage, "passage2": fresh(60) + "\n" + passage}
    rows = texts + clean + list(planted.values())
    d = tmp_path / "sf"
    table(spark, rows).write.parquet(str(d / "documents.parquet"))
    spark.createDataFrame(labels, "doc_id bigint, quality int, toxic int").write.parquet(str(d / "labels.parquet"))
    spark.createDataFrame([(0, item)], "item_id bigint, text string").write.parquet(str(d / "benchmark.parquet"))
    docs, sizes = spark.read.parquet(str(d / "documents.parquet")), {}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, str(d))
        if name != corpus_pipeline.STAGES[-1][0]:
            assert out.columns == docs.columns and out.dtypes == docs.dtypes
        out.write.parquet(str(tmp_path / name))
        docs = spark.read.parquet(str(tmp_path / name))
        sizes[name] = {x["doc_id"] for x in docs.select("doc_id").collect()}
    n = len(texts)
    at = {k: n + len(clean) + i for i, k in enumerate(planted)}
    final = sizes["byte_bpe"]
    assert at["toxic"] not in sizes["toxicity"] and at["copy"] not in final and at["near"] not in final and at["leak"] not in final
    assert {at["passage1"], at["passage2"], *range(n, n + len(clean))} <= final
    kept = {x["doc_id"]: x["text"] for x in spark.read.parquet(str(tmp_path / "decontamination")).collect()}
    assert passage in kept[at["passage1"]] and passage not in kept[at["passage2"]]
    tokens = {x["doc_id"]: x for x in docs.collect()}
    assert tokens[n]["token_ids"] == reference_tokens([clean[0]])[0] and all(x["round_trip"] for x in tokens.values())
    assert corpus_pipeline.run(spark, str(d)).count() == len(final)


# further cases --------------------------------------------------------------------------------

def test_items_of_any_id_and_several_passes(spark):
    r = random.Random(44)
    items = [sentence(r, 12) for _ in range(6)] + ["one two three four five"]
    docs = table(spark, [f"{sentence(r, 9)} {t.upper()} {sentence(r, 9)}" for t in items] + [sentence(r, 40), None, ""], extra=True)
    names = ["a", "b", None, "d", "e", "e", "short"]  # two rows are one item
    bench = spark.createDataFrame(list(zip(names, items)) + [("f", None), ("g", "too short")], "item_id string, text string").withColumn("doc_id", F.lit(1))
    want = {(i, n) for i, n in enumerate(names)}
    for most in (1 << 20, 200):
        got = decontaminate.find_leaks(docs, bench, pattern_bytes=most).collect()
        assert {(x["doc_id"], x["item_id"]) for x in got} == want
        of = {x["item_id"]: x["windows"] for x in got}
        assert of["a"] == 5 and of["e"] == 10 and of["short"] == 1 and all(x["windows_found"] == 5 for x in got if x["item_id"] not in ("short",))
    dates = bench.where("item_id = 'a'").withColumn("item_id", F.to_date(F.lit("2024-01-02")))
    assert str(decontaminate.find_leaks(docs, dates).first()["item_id"]) == "2024-01-02"


def test_bands_equal_brute_force(spark):
    """Quartiles, widths and the fall-back from class to language to all, from the measures themselves."""
    import math

    r = random.Random(45)
    rows = []
    for i in range(190):
        lang, n = ("en", 60) if i < 60 else ("en", 300) if i < 90 else ("de", 60) if i < 150 else ("fr", 60)
        text = sentence(r, n) if i % 19 else "".join(r.choice("\u1234\u4321xq#") for _ in range(4 * n))
        rows.append((i, text, lang if i % 31 else None, "s", len(text)))
    docs = spark.createDataFrame(rows, DOCS)
    m = {x["doc_id"]: x for x in fertility.measure(docs).collect()}
    got = {x["doc_id"]: set(x["failed"]) for x in fertility.fertility(docs).collect()}
    judged = [x for x in m.values() if x["tokens"] is not None and x["tokens"] >= fertility.LEAST_TOKENS]

    def band(group, name):
        if len(group) < fertility.LEAST_DOCS:
            return None
        v = sorted(x[name] for x in group)
        q = [v[max(math.ceil(p * len(v)), 1) - 1] for p in (0.25, 0.5, 0.75)]
        w = max(q[2] - q[0], abs(q[1]) * fertility.LEAST_WIDTH, 0.01)
        return q[0] - fertility.REACH * w, q[2] + fertility.REACH * w

    size = lambda x: math.floor(math.log2(x["tokens"]))
    for i, x in m.items():
        want = set()
        if x in judged:
            lang = [y for y in judged if (y["lang"] or "") == (x["lang"] or "")]
            for name in fertility.MEASURES:
                lo, hi = band([y for y in lang if size(y) == size(x)], name) or band(lang, name) or band(judged, name)
                if not lo <= x[name] <= hi:
                    want.add(name)
        assert got[i] == want
    assert any(got.values()) and not all(got.values())


def test_scores_equal_brute_force(spark):
    """Lexicon weights, plain and restored occurrences and the threshold, recomputed one document at a time."""
    import math
    import re

    texts, labels, hidden, clean = toxic_corpus()
    docs = table(spark, texts + hidden + clean)
    lab = spark.createDataFrame(labels, "doc_id bigint, quality int, toxic int")
    lexicon, threshold = toxicity.fit_lexicon(docs, lab)
    tox = sum(y for _, _, y in labels)
    seen = {}
    for (i, _, y), text in zip(labels, texts):
        for w in set(re.findall(r"[^\W_]+", text.lower())):
            seen.setdefault(w, [0, 0])[y] += 1
    n = len(labels)
    want = {w: math.log((b + 0.5) / (tox + 1)) - math.log((a + 0.5) / (n - tox + 1)) for w, (a, b) in seen.items()
            if (b + toxicity.PRIOR * tox / n) / (a + b + toxicity.PRIOR) >= toxicity.PURITY}
    assert set(lexicon) == set(want) and all(lexicon[w] == pytest.approx(want[w]) for w in want)
    dec = toxicity.Decoder(toxicity.trigram_costs(toxicity.trigram_counts(docs)))
    terms, spell = frozenset(lexicon), toxicity.Spellings(frozenset(lexicon))
    for x in toxicity.toxicity(docs, lab).collect():
        low = (texts + hidden + clean)[x["doc_id"]].lower()
        # the whole text with every suspect span written anew
        out, at = [], 0
        for a, b in toxicity.joined_spans([*toxicity.spans(low), *spell.spans(low)]):
            plain = [w for w in re.findall(r"[^\W_]+", low[a:b]) if w in terms]
            new = [w for w in re.findall(r"[^\W_]+", dec.decode(low[a:b])) if w in terms]
            out.append(max(sum(lexicon[w] for w in set(new) | set(plain) for _ in range(max(new.count(w), plain.count(w)))), 0.0))
            out.append(sum(lexicon[w] for w in re.findall(r"[^\W_]+", low[at:a]) if w in terms))
            at = b
        out.append(sum(lexicon[w] for w in re.findall(r"[^\W_]+", low[at:]) if w in terms))
        assert x["score"] == pytest.approx(sum(out), abs=1e-5) and x["toxic"] == (x["score"] >= threshold)
