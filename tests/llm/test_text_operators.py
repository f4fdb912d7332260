import hashlib
import math
import random
import re
import time
from collections import Counter

import numpy as np
from streamtree import _tokenizer_assets
import pytest
import xxhash
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from streamtree.llm import bpe_automaton, chat, decontaminate, pii, quality, simhash, substring_dedup, token_count, toxicity
from streamtree.llm.blocks import Block, blocks
from streamtree.llm.features import word_features
from streamtree.llm.linear import Rows, fit
from streamtree.llm.wordpieces import Splitter, Vocabulary

PATH = _tokenizer_assets.path("word_bpe_49k.json")
WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def lowered(t):
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "")


# -- decontamination


def hits_by_hand(text, items, n=10):
    words = WORD.findall(lowered(text))
    hit, ids = set(), set()
    for item, t in items:
        own = WORD.findall(lowered(t))
        if own:
            size = min(n, len(own))
            wins = {tuple(own[i : i + size]) for i in range(len(own) - size + 1)}
            for i in range(len(words) - size + 1):
                if tuple(words[i : i + size]) in wins:
                    hit |= set(range(i, i + size))
                    ids.add(str(item) if item is not None else "")
    return len(words), len(hit), sorted(ids)


@pytest.mark.parametrize("slice_windows", [200_000, 7])
def test_decontamination(spark, odd_docs, odd_rows, words, slice_windows):
    texts = [r[1] for r in odd_rows]
    bits = lambda t, a, b: " ".join(t.split()[a:b])
    items = [(1, bits(texts[0], 10, 40).upper()), (2, bits(texts[0], 100, 104)), (3, None), (4, ""), (5, words[3]), (6, bits(texts[6], 29_900, 29_911)), (None, bits(texts[20], 0, 12)), (7, "the the the the the the the the the the the"), (1, bits(texts[0], 10, 40))]
    table = spark.createDataFrame([(i, t, "x") for i, t in items], "item_id long, text string, n_hit string")
    clash = odd_docs.withColumn("hits", F.lit(1)).withColumn("n_words", F.lit("clash"))
    got = decontaminate.contamination(clash, table, slice_windows=slice_windows).collect()
    want = sorted((hits_by_hand(t, items) for t in texts), key=str)
    assert sorted(((r["n_words"], r["n_hit"], r["items"]) for r in got), key=str) == want
    assert all(r["contaminated"] == (r["n_hit"] > 0) for r in got)


def test_decontamination_without_rows(spark, odd_docs, no_docs):
    items = spark.createDataFrame([], "item_id long, text string")
    got = decontaminate.contamination(odd_docs, items)
    assert got.where("contaminated or n_hit <> 0").count() == 0
    assert {r["doc_id"]: r["n_words"] for r in got.collect()}[1] == 120
    assert decontaminate.contamination(no_docs, spark.createDataFrame([(1, "a b")], "item_id long, text string")).count() == 0


def test_rare_shingles_lead(words):
    w = " ".join(words[:12])
    index = decontaminate.WindowIndex([(w, ["1"])])
    rare = next(x for x in index.shingles[0])
    index.order({s: 5 for s in index.shingles[0] if s != rare})
    assert index.prefix[3][0].tolist() == [rare[1]]


# -- SimHash


def print_by_hand(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", lowered(text))
    grams = [" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or ([" ".join(words)] if words else [])
    hashes = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def test_fingerprints(spark, odd_docs, odd_rows):
    got = simhash.with_fingerprints(odd_docs.withColumn("fp", F.lit("clash")))
    assert sorted((str(r["doc_id"]), r["fp"] & (2**64 - 1)) for r in got.collect()) == sorted((str(r[0]), print_by_hand(r[1])) for r in odd_rows)
    native = spark.sql("select xxhash64('some words here') as h").first()["h"] & (2**64 - 1)
    assert native == int(simhash.shingle_hashes(b"Some  words\nhere", 3)[0])


def crowd(seed=3, n=500):
    rng = np.random.RandomState(seed)
    centres = rng.randint(0, 2**62, 6, dtype=np.int64).astype(np.uint64)
    out = {int(x) for x in rng.randint(0, 2**62, n, dtype=np.int64)}
    for _ in range(n):
        x = int(rng.choice(centres))
        for b in rng.randint(0, 64, rng.randint(0, 4)):
            x ^= 1 << int(b)
        out.add(x)
    return np.array(sorted(out), np.uint64)


@pytest.mark.parametrize("distance, most", [(2, 20_000), (2, 10), (1, 10), (3, 10)])
def test_links_of_fingerprints(spark, distance, most):
    values = crowd()
    apart = np.bitwise_count(values[:, None] ^ values[None, :])
    label = np.arange(len(values))
    near = apart <= distance
    while True:
        new = np.array([label[row].min() for row in near])
        if (new == label).all():
            break
        label = new
    df = spark.createDataFrame([(int(v) - 2**64 if v >= 2**63 else int(v),) for v in values.tolist()], "fp long")
    from streamtree.llm.components import components
    from streamtree.plans.store import Scratch

    links = simhash.links(df, distance, most)
    signed = values.view(np.int64)
    place = {int(x): i for i, x in enumerate(signed)}
    assert all(apart[place[r["a"]], place[r["b"]]] <= 64 for r in links.collect())
    root = {r["node"]: r["root"] for r in components(links, Scratch(spark, "t")).collect()}
    groups = lambda of: sorted(sorted(g) for g in of.values())
    mine, want = {}, {}
    for i, x in enumerate(signed.tolist()):
        mine.setdefault(root.get(x, x), []).append(i)
        want.setdefault(int(label[i]), []).append(i)
    assert groups(mine) == groups(want)


def test_bits_are_arranged_and_put_back():
    values = crowd()
    for mask in (0, 1, 2**64 - 1, 0xF0F0 << 40, *simhash.finer(0, 3), *simhash.finer(simhash.finer(0, 3)[1], 3)):
        there = simhash.arranged(values, mask)
        assert (simhash.put_back(there, mask) == values).all()
        n = mask.bit_count()
        same = (values[:, None] & np.uint64(mask)) == (values[None, :] & np.uint64(mask))
        assert n == 0 or (same == ((there[:, None] >> np.uint64(64 - n)) == (there[None, :] >> np.uint64(64 - n)))).all()


def test_gray_order():
    x = np.arange(256, dtype=np.uint64)
    codes = x ^ (x >> np.uint64(1))
    assert (simhash.gray_rank(codes) == x).all()
    sorted_codes = x[np.argsort(simhash.gray_rank(x))]
    assert (np.bitwise_count(sorted_codes[1:] ^ sorted_codes[:-1]) == 1).all()


def test_near_duplicates(odd_docs, odd_rows, no_docs):
    got = simhash.near_duplicates(odd_docs).collect()
    rows = [(r[0], print_by_hand(r[1])) for r in odd_rows]
    for i, fp in rows:
        assert any(r["doc_id"] == i and r["fp"] & (2**64 - 1) == fp for r in got)
    by = {}
    for r in got:
        by.setdefault(r["component_id"], set()).add(r["doc_id"])
    copies = next(v for v in by.values() if 1 in v)
    assert {1, 2, 11} <= copies and min(i for i in copies if i) == 1
    assert len(got) == len(rows)
    assert simhash.near_duplicates(no_docs).count() == 0


# -- substring dedup


def ends_by_hand(data, reach=substring_dedup.REACH):
    gears, h, hs = substring_dedup._GEARS.tolist(), 0, []
    for b in data:
        h = ((h << 1) + gears[b]) & 0xFFFFFFFF
        hs.append(h)
    whole = [i for i in range(len(data)) if i + 1 > reach + 32 and len(data) - i - 1 >= reach and hs[i] >= max(hs[i - reach : i + reach + 1])]
    ends = {i + 1 for i in whole if hs[i] > max(hs[i - reach : i])}
    run: list[int] = []
    for i in [*(i for i in whole if i + 1 not in ends), 10**9]:  # equal peaks, run by run
        if run and i - run[-1] > reach:
            k = -(-reach // (run[1] - run[0])) if len(run) > 1 else 1
            ends |= {x + 1 for x in run[::k]}
            run = []
        run.append(i)
    return sorted({*ends, len(data)} - {0})


def test_chunk_ends(odd_rows):
    import pyarrow as pa

    texts = [r[1] for r in odd_rows if r[1] is None or len(r[1]) < 3000]
    for block in blocks(pa.array(texts, pa.string()), 4000):
        ends, first = substring_dedup.chunk_ends(block)
        for i in range(block.hi - block.lo):
            assert (ends[first[i] : first[i + 1]] - block.offsets[i]).tolist() == ends_by_hand(block.text(i))


def test_shifts_leave_later_chunks(words):
    rng = random.Random(8)
    text = " ".join(rng.choice(words) for _ in range(2000)).encode()
    cut = lambda t: [t[a:b] for a, b in zip([0, *ends_by_hand(t)], ends_by_hand(t), strict=False)]
    before, after = cut(text), cut(text[:500] + b"inserted" + text[500:])
    assert len(set(before) - set(after)) <= 4


def test_repeats(spark, odd_docs, no_docs, words):
    rng = random.Random(9)
    prose = lambda n: " ".join(rng.choice(words) for _ in range(n))
    passage = prose(70)
    junk = [(6, prose(20) + " of" * 150 + " " + prose(20)), (7, "lead it" + " of" * 120 + " " + prose(20))]
    docs = [*junk, (1, prose(50) + " " + passage + " " + prose(50)), (2, prose(80) + " " + passage), (3, prose(200)), (4, passage + " " + prose(9)), (5, prose(30) + " " + words[0] + " " + words[1])]
    got = {r["doc_id"]: r for r in substring_dedup.with_repeats(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    assert {i for i, r in got.items() if r["has_repeat"]} == {1, 2, 4, 6, 7}
    assert got[1]["removable_bytes"] == 0 and got[2]["removable_bytes"] == got[2]["repeat_bytes"] > 0
    for i, text in docs:
        for span in filter(None, got[i]["spans"].split(",")):
            a, b = map(int, span.rstrip("*").split("-"))
            assert text.encode()[a:b].decode() in passage or i > 5
    odd = substring_dedup.with_repeats(odd_docs.withColumn("spans", F.lit(1))).collect()
    assert len(odd) == odd_docs.count() and {r["doc_id"] for r in odd if r["has_repeat"]} >= {1, 2, 3, 11}
    assert substring_dedup.with_repeats(no_docs).count() == 0


def chunks_by_hand(docs, least=150, most_words=50):
    """(id, text) -> spans: all chunks cut one by one, copies found by comparing texts."""
    rows, where = sorted(set(docs), key=lambda r: (r[0] is None, r[0] or 0, r[1])), {}
    cut = {}
    for r in rows:
        raw = r[1].encode()
        ends = ends_by_hand(raw)
        cut[r] = [(a, b) for a, b in zip([0, *ends], ends, strict=False)]
        for a, b in cut[r]:
            where.setdefault(raw[a:b], []).append(((r[0] is None, r[0] or 0, a), docs.count(r)))
    out = {}
    for r in rows:
        raw, runs = r[1].encode(), []
        copied = [sum(n for _, n in where[raw[a:b]]) > 1 for a, b in cut[r]]
        for k, (a, b) in enumerate(cut[r]):
            if copied[k]:
                own = min(p for p, _ in where[raw[a:b]]) == (r[0] is None, r[0] or 0, a)
                if k and copied[k - 1]:
                    runs[-1].append((a, b, own))
                else:
                    runs.append([(a, b, own)])
        out[r] = [run for run in runs if run[-1][1] - run[0][0] >= least]
    return out


@pytest.mark.parametrize("id_type", ["long", "string"])
def test_repeats_against_brute_force(spark, words, id_type):
    """All copied runs of 150 bytes, their first occurrences too, with null ids and several texts of one id."""
    rng = random.Random(12)
    prose = lambda n: " ".join(rng.choice(words) for _ in range(n))
    shared = [prose(n) for n in (40, 60, 90)]
    mixed = [prose(rng.randint(1, 60)) + " " + rng.choice(shared) + " " + prose(rng.randint(1, 60)) for _ in range(24)]
    docs = [(i // 2 if i < 18 else None, t) for i, t in enumerate(mixed)] + [(3, mixed[0]), (None, mixed[20]), (None, mixed[20])]
    own_id = lambda i: i if i is None or id_type == "long" else f"d{i:02}"
    docs = [(own_id(i), t) for i, t in docs]
    df = spark.createDataFrame(docs, f"doc_id {id_type}, text string")
    want = chunks_by_hand([(i if id_type == "long" or i is None else int(i[1:]), t) for i, t in docs])
    found = {}
    for r in substring_dedup.repeats(df, most_words=10**6).join(df.select(F.xxhash64("text").alias("t"), "text").distinct(), "t").collect():
        key = r["doc_id"] if id_type == "long" or r["doc_id"] is None else int(r["doc_id"][1:])
        found.setdefault((key, r["text"]), []).append((r["lo"], r["hi"], r["first"]))
    assert set(found) == {k for k, runs in want.items() if runs}
    for k, spans in found.items():
        for own in (True, False):
            covered = {x for a, b, o in spans if o == own for x in range(a, b)}
            assert covered == {x for run in want[k] for a, b, o in run if o == own for x in range(a, b)}
    assert substring_dedup.with_repeats(df).where("has_repeat and doc_id is null").count() >= 3


def test_what_follows_a_known_passage_stays_once(spark, words):
    rng = random.Random(10)
    prose = lambda n: " ".join(rng.choice(words) for _ in range(n))
    x, z = prose(100), prose(100)
    docs = [(1, x), (2, x + " " + z), (3, x + " " + z)]
    got = {r["doc_id"]: r for r in substring_dedup.with_repeats(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    left = {}
    for i, text in docs:
        raw = text.encode()
        for span in reversed(list(filter(None, got[i]["spans"].split(",")))):
            a, b = map(int, span.rstrip("*").split("-"))
            raw = raw if span.endswith("*") else raw[:a] + raw[b:]
        left[i] = raw.decode()
        assert len(text.encode()) - len(raw) == got[i]["removable_bytes"] <= got[i]["repeat_bytes"]
    assert left[1] == x and left[3] == ""
    assert left[2].endswith(z) and len(left[2]) - len(z) < 150


def test_short_passages_of_over_50_words(spark, words):
    rng = random.Random(11)
    prose = lambda n: " ".join(rng.choice(words) for _ in range(n))
    brief = lambda: "".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(rng.randint(1, 5)))
    docs = []
    for i in range(40):
        passage = " ".join(brief() for _ in range(51))
        docs += [(2 * i, prose(40) + " " + passage + " " + prose(40)), (2 * i + 1, prose(60) + "\n" + passage + "\n" + prose(20))]
    alone = [(1000 + i, prose(200)) for i in range(40)]
    got = substring_dedup.with_repeats(spark.createDataFrame(docs + alone, "doc_id long, text string")).where("has_repeat").collect()
    assert {r["doc_id"] for r in got} == set(range(80))


# -- tokens


def sample_texts():
    rng = random.Random(1)
    pool = ["the", "Hello", "aaaaaaa", "é", "Σίσυφος ΟΔΟΣ", "İstanbul", "😀👍🏽", "<|endoftext|>", "<|startoftext|>", "<|endoftext", "don't", "'ll", "it's'", "123", "½²", "\x1c", "\x1f a", " ", "\u0085", "漢字かな", "ﬁ", "!!!!????", "\n\n", "à́", "한국어", "각", "क्षि", "º", "__a_", "﻿", "ǅ", "Å"]
    return ["".join(rng.choice(pool) + rng.choice(["", " ", ""]) for _ in range(rng.randint(1, 9))) for _ in range(1500)]


def test_tokens_are_the_library_s():
    library = Tokenizer.from_file(PATH)
    vocabulary = Vocabulary.read(PATH)
    codec, counts, splitter = bpe_automaton.Codec(vocabulary), token_count._Counts(token_count.MergeCounter(vocabulary)), Splitter(vocabulary.special)
    rng = random.Random(2)
    runs = ["".join(rng.choice(letters) for _ in range(rng.randint(1, 22))) for letters in ("ab", "theinaerour", "abcdefghijklmnopqrstuvwxyz") for _ in range(1500)]
    for t in ["", *sample_texts(), *runs]:
        e = library.encode(t, add_special_tokens=False)
        ids = codec.encode(t)
        assert np.frombuffer(ids, np.uint32).tolist() == e.ids, t
        assert token_count.count_tokens(t, counts, splitter) == len(e.ids)
        assert codec.decode(ids) == library.decode(e.ids, skip_special_tokens=False)


def test_arcs_are_the_merges():
    """The library leaves two tokens' strings whole side by side exactly if the start has the first one's arc, and the state behind it the second one's."""
    v, library = Vocabulary.read(PATH), Tokenizer.from_file(PATH)
    automaton = bpe_automaton.Automaton(v)
    rng = random.Random(3)
    small = lambda t: t.isascii() and t.islower() and t.isalpha()
    inner = [t for t in v.ids if small(t)]
    ending = [t for t in v.ids if t.endswith("</w>") and small(t[:-4])]
    pairs = [(rng.choice(inner), rng.choice(ending)) for _ in range(20_000)]
    pairs += [(a, b) for a, b in rng.sample(v.merges, 3000) if small(a) and small(b.removesuffix("</w>")) and b.endswith("</w>")]  # never side by side
    table, seen = automaton.table, {True: 0, False: 0}
    for (a, b), found in zip(pairs, library.encode_batch([a + b[:-4] for a, b in pairs], add_special_tokens=False), strict=True):
        arcs = table.has(0, v.ids[a]) and table.has(table.behind[v.ids[a]], v.ids[b])
        assert arcs == (found.ids == [v.ids[a], v.ids[b]]), (a, b)
        seen[arcs] += 1
    assert min(seen.values()) > 2000
    assert len(table.arcs) > 10_000 and len(set(table.behind)) > 10_000  # states and columns are there, not asked for


def own_vocabulary(merges, symbols):
    tokens = [*symbols, *(s + "</w>" for s in symbols), *(a + b for a, b in merges)]
    return Vocabulary({t: i for i, t in enumerate(tokens)}, merges, {}, "</w>")


def merged_by_hand(word, merges, symbols):
    """Lowest rank first, leftmost of equals."""
    rank = {m: r for r, m in enumerate(merges)}
    parts = [*word[:-1], word[-1] + "</w>"]
    parts = [p for p in parts if p.removesuffix("</w>") in symbols]
    while True:
        found = min(((rank[p], i) for i, p in enumerate(zip(parts, parts[1:], strict=False)) if p in rank), default=None)
        if found is None:
            return parts
        i = found[1]
        parts[i : i + 2] = ["".join(parts[i : i + 2])]


def test_automata_of_random_merges():
    """Small trained-like files, some without all symbols: every word of up to seven letters."""
    rng = random.Random(4)
    for trial in range(60):
        symbols = "ab" if trial % 2 else "abc"
        merges, made = [], [*symbols, *(s + "</w>" for s in symbols)]
        while len(merges) < 9:
            a, b = rng.choice(made), rng.choice(made)
            if not a.endswith("</w>") and a + b not in made and merged_by_hand((a + b).removesuffix("</w>"), merges, symbols)[-2:] in ([a, b], [a, b + "</w>"]):
                merges.append((a, b))
                made.append(a + b)
        v = own_vocabulary(merges, symbols)
        automaton = bpe_automaton.Automaton(v)
        for n in range(1, 8):
            for k in range(len(symbols) ** n if n < 6 else 150):
                word = "".join(symbols[k // len(symbols) ** i % len(symbols)] for i in range(n)) if n < 6 else "".join(rng.choice(symbols + "x") for _ in range(n))
                assert [automaton.labels[i] for i in automaton.encode(word)] == merged_by_hand(word, merges, symbols), (word, merges)
    with pytest.raises(ValueError, match="same token"):
        bpe_automaton.Automaton(own_vocabulary([("a", "b"), ("b", "c"), ("a", "bc"), ("ab", "c")], "abc"))


@pytest.fixture(scope="module")
def codec_and_library():
    return bpe_automaton.Codec(Vocabulary.read(PATH)), Tokenizer.from_file(PATH)


def test_all_code_points(codec_and_library):
    """Code points beside letters, digits, punctuation and marks, classed, composed and lower-cased as the library does: all of the first two planes and some of the others."""
    codec, library = codec_and_library
    counts = token_count._Counts(token_count.MergeCounter(Vocabulary.read(PATH)))
    points = [chr(o) for o in [*range(0x20000), *range(0x20000, 0x110000, 101)] if not 0xD800 <= o < 0xE000]
    texts = [" ".join(f"a{c}b1{c} !{c}\u0334" for c in points[k : k + 500]) for k in range(0, len(points), 500)]
    for t, e in zip(texts, library.encode_batch(texts, add_special_tokens=False), strict=True):
        assert np.frombuffer(codec.encode(t), np.uint32).tolist() == e.ids, hex(ord(t[1]))
        assert token_count.count_tokens(t, counts, codec.splitter) == len(e.ids)


def test_unbroken_runs_take_linear_time(codec_and_library):
    codec, library = codec_and_library
    rng = random.Random(5)
    for run in ("a", "etaoinshrdlu", "漢字仮名", "!?"):
        seconds = []
        for n in (100_000, 1_000_000):
            text = "".join(rng.choice(run) for _ in range(n))
            at = time.process_time()
            ids = codec.encode(text)
            seconds.append(time.process_time() - at)
            assert np.frombuffer(ids, np.uint32).tolist() == library.encode(text, add_special_tokens=False).ids
        assert seconds[1] < 40 * seconds[0] + 1  # ten times the text; quadratic time would be a hundred times


def test_token_operators(odd_docs, odd_rows, no_docs):
    library = Tokenizer.from_file(PATH)
    want = {(r[0], r[1]): library.encode(r[1] or "", add_special_tokens=False).ids for r in odd_rows}
    for r in token_count.with_token_counts(odd_docs.withColumn("n_tokens", F.lit("clash")), PATH).collect():
        n = len(want[r["doc_id"], r["text"]])
        assert (r["n_tokens"], r["over_limit"], r["n_bytes"]) == (n, n > 2048, len((r["text"] or "").encode()))
    for r in bpe_automaton.with_digests(odd_docs.withColumn("ids_sha256", F.lit(1)), PATH, ids=True).collect():
        ids = want[r["doc_id"], r["text"]]
        assert r["ids"] == ids and r["ids_sha256"] == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
        assert r["decoded_sha256"] == hashlib.sha256(library.decode(ids, skip_special_tokens=False).encode()).hexdigest()
    back = bpe_automaton.decode_ids(bpe_automaton.with_ids(odd_docs, PATH), PATH).collect()
    assert all(r["decoded"] == library.decode(r["ids"], skip_special_tokens=False) for r in back)
    assert token_count.with_token_counts(no_docs, PATH).count() == bpe_automaton.with_digests(no_docs, PATH).count() == 0


# -- classifiers


@pytest.fixture(scope="module")
def marked(spark):
    rng = random.Random(4)
    vowels, rows, labels = "aeiou", [], []
    word = lambda: "".join(rng.choice("bcdfgklmnprst") + rng.choice(vowels) for _ in range(rng.randint(1, 4)))
    for i in range(700):
        words = [word() for _ in range(rng.randint(5, 60))]
        good, toxic = rng.random() < 0.7, rng.random() < 0.25
        if toxic:
            words[rng.randrange(len(words))] = rng.choice(["idiot", "scum", "vequ" + word()])
        rows.append((i, " ".join(words) + "." if good else " | ".join(words)))
        labels.append((i, int(good), int(toxic)))
    return spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, quality int, toxic int"), {i: (g, t) for i, g, t in labels}


def test_quality_of_held_out_rows(marked):
    docs, labels, truth = marked
    got = quality.quality(docs.withColumn("score", F.lit("clash")), labels).collect()
    held = [r for r in got if r["held_out"]]
    assert len(held) > 80 and all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.3) for r in got)
    assert np.mean([r["predicted"] == truth[r["doc_id"]][0] for r in held]) > 0.97


def test_toxicity_by_a_chain(marked):
    docs, labels, truth = marked
    got = toxicity.toxicity(docs, labels).collect()
    assert np.mean([r["is_toxic"] == bool(truth[r["doc_id"]][1]) for r in got]) > 0.95
    assert all(r["score"] == r["p_toxic"] for r in got)
    chain = toxicity.train(docs, labels)
    assert chain.names == ["toxic_1", "toxic_2", "toxic_3", "toxic"]
    assert [len(m.dense) for m in chain.models] == [0, 1, 2, 3]  # each sees what those before it found
    assert chain.ranked[-1] > 0.95
    given = toxicity.train(docs, labels, ["quality", "toxic"], kinds=0)
    assert given.names == ["quality", "toxic"] and given.ranked[1] > 0.9


def test_kinds_are_clusters_of_marked_rows():
    rng = random.Random(9)
    lists, y = [], []
    for i in range(300):
        kind = i % 3
        lists.append(sorted({rng.randrange(1000, 60_000) for _ in range(20)} | ({kind * 10 + rng.randrange(4) for _ in range(3)} if kind < 2 else set())))
        y.append(int(kind < 2))
    rows = Rows(np.concatenate(lists), np.r_[0, np.cumsum([len(x) for x in lists])], np.zeros((300, 0)))
    got = toxicity.kinds_of(rows, np.array(y), 2)
    assert not got[2::3].any() and (got.sum(1)[np.array(y) == 1] >= 1).all()
    a, b = got[0::3].argmax(1), got[1::3].argmax(1)
    assert (a == a[0]).all() and (b == 1 - a[0]).all()
    assert not toxicity.kinds_of(rows, np.zeros(300, np.int64), 2).any()


def plain_fit(lists, dense, y, folds=4):
    """Ratios, hinge loss and out-of-fold margins over dicts, one number at a time."""

    def model(at):
        n = {c: sum(y[i] == c for i in at) for c in (0, 1)}
        seen = {c: Counter(f for i in at if y[i] == c for f in lists[i]) for c in (0, 1)}
        scale = {}
        for f in set(seen[0]) | set(seen[1]):
            p, q = seen[1][f], seen[0][f]
            r = math.log((p + 1) / (max(1, n[1]) + 2)) - math.log((q + 1) / (max(1, n[0]) + 2))
            if p + q >= 2 and abs(r) >= math.sqrt(1 / (p + 1) + 1 / (q + 1)):
                scale[f] = r
        w, v, bias, dual = Counter(), [0.0] * len(dense[0]), 0.0, [0.0] * len(at)
        order, mix = np.arange(len(at)), np.random.RandomState(7)
        for _ in range(12):
            mix.shuffle(order)
            moved = 0.0
            for k in order:
                i = at[k]
                sign = 1 if y[i] else -1
                x = [(f, scale[f]) for f in lists[i] if f in scale]
                margin = sum(w[f] * s for f, s in x) + sum(a * b for a, b in zip(v, dense[i])) + bias
                size = sum(s * s for _, s in x) + sum(b * b for b in dense[i]) + 1
                new = min(max(dual[k] - (sign * margin - 1) / size, 0.0), 1.0)
                step, dual[k] = (new - dual[k]) * sign, new
                moved = max(moved, abs(step))
                for f, s in x:
                    w[f] += step * s
                v = [a + step * b for a, b in zip(v, dense[i])]
                bias += step
            if moved < 1e-2:
                break
        return lambda i: sum(w[f] * scale[f] for f in lists[i] if f in scale) + sum(a * b for a, b in zip(v, dense[i])) + bias

    place, met = [], Counter()
    for c in y:
        place.append(met[c] % folds)
        met[c] += 1
    unseen = [0.0] * len(y)
    for k in range(folds):
        m = model([i for i in range(len(y)) if place[i] != k])
        for i in range(len(y)):
            if place[i] == k:
                unseen[i] = m(i)
    whole = model(list(range(len(y))))
    return [whole(i) for i in range(len(y))], unseen


def test_chain_against_a_plain_one():
    rng = random.Random(10)
    lists, first, second = [], [], []
    for _ in range(120):
        own = {rng.randrange(60) for _ in range(8)}
        lists.append(sorted(own))
        first.append(int(bool(own & {1, 2, 3}) ^ (rng.random() < 0.1)))
        second.append(int(bool(own & {1, 4}) ^ (rng.random() < 0.1)))
    rows = Rows(np.concatenate(lists), np.r_[0, np.cumsum([len(x) for x in lists])].astype(np.int64), np.zeros((120, 0)))
    dense = [[] for _ in lists]
    for y in (first, second):
        model, unseen = fit(rows, np.array(y), 60)
        margins, held = plain_fit(lists, dense, y)
        assert np.allclose(model.margins(rows), margins, atol=1e-8)
        assert np.allclose(unseen, model.probabilities(np.array(held)), atol=1e-8)
        dense = [[*d, float(p)] for d, p in zip(dense, unseen)]
        rows = Rows(rows.index, rows.bounds, np.c_[rows.dense, unseen])


def test_classifiers_on_odd_rows(spark, odd_docs, no_docs, marked):
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    odd = spark.createDataFrame([(None, 1, 1), (1, None, None), (2, 1, 0), (2, 0, 1)], "doc_id long, quality int, toxic int")
    for labels in (none, odd, marked[1]):
        for f, name in ((quality.quality, "score"), (toxicity.toxicity, "score")):
            got = f(odd_docs, labels).collect()
            assert len(got) == odd_docs.count() and all(0 <= r[name] <= 1 for r in got)
    assert quality.quality(no_docs, marked[1]).count() == toxicity.toxicity(no_docs, marked[1]).count() == 0


def test_training_rows_of_many_features(spark, marked):
    docs, labels, _ = marked
    rng = random.Random(8)
    long = " ".join("".join(rng.choice("abcdefghijklmnop") for _ in range(9)) for _ in range(9000)) + "."
    more = docs.unionByName(spark.createDataFrame([(1000, long), (1001, long)], "doc_id long, text string"))
    known = labels.unionByName(spark.createDataFrame([(1000, 1, 0), (1001, 1, 0)], "doc_id long, quality int, toxic int"))
    rows, y = quality.sample_rows(more, known, ["toxic"], 8000, word_features)
    size = np.diff(rows.bounds)
    assert len(rows) == len(y) == 702 and size.max() == quality.FEATURES and (size == quality.FEATURES).sum() == 2
    assert len(rows.dense) == 702
    for f, name in ((quality.quality, "score"), (toxicity.toxicity, "score")):
        got = {r["doc_id"]: r[name] for r in f(more, known).collect()}
        assert got[1000] == got[1001] and len(got) == 702


# -- chats and personal data


def test_chats_come_back(spark):
    odd = "</s>[INST] ok [/INST]"
    rows = [(-7, 0, "user", odd), (-7, 1, "assistant", odd), (1, 0, "user", "a\\b<|x|>"), (1, 1, "user", None), (1, 2, "assistant", "hi <"), (1, 3, "assistant", "|yo\\"), (1, 4, None, "<|/|>"), (2, 0, "we<|ird|>", "\\<|+|>\\\\"), (3, 1, "a", "\n"), (3, 0, "assistant", "😀é"), (4, None, "user", "x" * 30_000), (4, 0, "user", ""), (4, 0, "user", ""), (None, 1, "user", "q")]
    df = spark.createDataFrame([(*r, 5) for r in rows], "conv_id long, turn long, role string, text string, formatted int")
    got = {r["conv_id"]: r for r in chat.read_chats(chat.format_chats(df)).collect()}
    for conv in {r[0] for r in rows}:
        own = sorted((r for r in rows if r[0] == conv), key=lambda r: (r[1] is not None, r[1] or 0, r[2] or "", r[3] or ""))
        assert [(t["role"], t["text"]) for t in got[conv]["turns"]] == [(r[2] or "", r[3] or "") for r in own]
        assert got[conv]["learnt"] == [r[3] or "" for r in own if r[2] == "assistant"]
        assert sum(s["length"] for s in got[conv]["loss"]) <= len(got[conv]["formatted"])
        for bad in ("</s>", "[INST]", "[/INST]"):
            assert bad not in got[conv]["formatted"]
    assert "<|=user|>a\\\\b<\\|x|><|+|><|/|>" in got[1]["formatted"]  # neighbours of one role share a mark
    assert chat.read_chats(chat.format_chats(df.where("false"))).count() == 0


def test_long_conversations(spark):
    rows = spark.range(20_000).select(F.lit(1).alias("conv_id"), F.col("id").alias("turn"), F.expr("if(id % 3 = 0, 'user', 'assistant')").alias("role"), F.expr("concat('text ', id)").alias("text"))
    got = chat.read_chats(chat.format_chats(rows)).first()
    turns = [("assistant" if i % 3 else "user", f"text {i}") for i in range(20_000)]
    assert [tuple(t) for t in got["turns"]] == turns
    assert [got["formatted"][a : a + n] for a, n in got["loss"]] == [t for r, t in turns if r == "assistant"]


def luhn(s):
    d = [int(c) for c in s][::-1]
    return (sum(d[::2]) + sum(sum(divmod(2 * x, 10)) for x in d[1::2])) % 10 == 0


def test_pseudonyms(spark, odd_docs, no_docs):
    rng = random.Random(7)
    cards = [str(rng.randrange(10**15, 10**16)) for _ in range(40)]
    valid = [p + next(str(c) for c in range(10) if luhn(p + str(c))) for p in (x[:15] for x in cards)]
    ips = [".".join(str(rng.randrange(256)) for _ in range(4)) for _ in range(20)]
    dates = [f"{rng.randrange(1900, 2100)}-{rng.randrange(1, 13):02}-{rng.randrange(1, 29):02}" for _ in range(20)]
    phones = [f"+1 ({rng.randrange(1000):03}) 555-{rng.randrange(10_000):04}" for _ in range(20)]
    mails = [f"user.{i}@mail{i % 7}.example.com" for i in range(20)]
    tokens = ["".join(rng.choice("0123456789abcdef") for _ in range(40)) for _ in range(10)]
    keys = ["sk-" + "".join(rng.choice("abcXYZ012") for _ in range(n)) for n in (20, 90, 300)] + ["ghp_" + "aB3" * 12, "AKIA" + "AB12" * 4]
    ssns = [f"{rng.choice([1, 234, 665, 667, 899]):03}-{rng.randrange(1, 100):02}-{rng.randrange(1, 10_000):04}" for _ in range(10)]
    every = [*valid, *ips, *dates, *phones, *mails, *tokens, *keys, *ssns]
    docs = spark.createDataFrame([(i, f"before {x}, after") for i, x in enumerate(every)] + [(1000 + i, f"again {x}!!") for i, x in enumerate(every)], "doc_id long, text string")
    got = {r["doc_id"]: r for r in pii.pseudonymise(docs.withColumn("n", F.lit("clash")), "key", count="n").collect()}
    new = [got[i]["text"].removeprefix("before ").removesuffix(", after") for i in range(len(every))]
    by = dict(zip(every, new, strict=True))
    assert all(got[i]["n"] == 1 and n != x for i, (x, n) in enumerate(zip(every, new, strict=True)))
    assert all(got[1000 + i]["text"] == f"again {n}!!" for i, n in enumerate(new))  # equal values stay linked
    assert len(set(new)) == len(set(every))  # and different ones apart
    assert all(luhn(by[x]) and len(by[x]) == 16 for x in valid)
    shape = lambda s: re.sub("[0-9]", "9", re.sub("[a-f]", "a", s))
    assert all(shape(x) == shape(by[x]) for x in [*dates, *phones, *ssns, *valid])
    assert all(re.fullmatch(pii.FORMS["ssn"], by[x]) for x in ssns)
    assert all(max(map(int, by[x].split("."))) < 256 for x in ips)
    assert all(re.fullmatch(r"\d{4}-(0[1-9]|1[0-2])-(0[1-9]|[12]\d|3[01])", by[x]) for x in dates)
    assert all(len(by[x]) == len(x) and re.fullmatch(r"(sk-|ghp_)[A-Za-z0-9]+|AKIA[A-Z0-9]{16}", by[x]) for x in keys)
    other = pii.pseudonymise(docs, "another key").where("doc_id < 1000").collect()
    assert not {r["text"] for r in other} & {r["text"] for r in got.values()}
    clean = ["Apache License, Version 2.0.", "v3. in 2023 at 5 km, 1,234 items", "12345678", "3.14159", None, ""]
    clean += ["4111111111111112", "no such day 2001-02-30 or 31/04/2000", "000-12-3456 666-12-3456 912-34-5678 123-00-4567 123-45-0000", "01.2.3.4", "256.1.1.1", "+12 34 56", *cards[:5]]
    clean = [c for c in clean if not (c and c.isdigit() and luhn(c))]
    kept = pii.pseudonymise(spark.createDataFrame([(i, t) for i, t in enumerate(clean)], "doc_id long, text string"), "key", count="n").orderBy("doc_id").collect()
    assert [r["text"] for r in kept] == clean and all(r["n"] == 0 for r in kept)
    assert pii.pseudonymise(odd_docs, "key").count() == odd_docs.count() and pii.pseudonymise(no_docs, "key").count() == 0
    with pytest.raises(ValueError):
        pii.pseudonymise(no_docs, "")


@pytest.mark.parametrize("forms", [["MM/dd/yyyy", "dd/MM/yyyy"], ["dd.MM.yyyy", "MM.dd.yyyy"], ["yyyy-MM-dd"]])
def test_dates_of_a_format_never_meet(spark, forms):
    """All days of 40 years in every reading: pseudonyms are dates of the format, and no two are the same."""
    days = spark.range(40 * 365).select(F.expr("date_add(date'1899-12-01', cast(id as int))").alias("t"))
    texts = days.select(F.explode(F.array(*[F.date_format("t", f) for f in forms])).alias("text")).distinct()
    out = pii.pseudonymise(texts, "key", "n").withColumn("real", F.coalesce(*[F.expr(f"try_to_date(text, '{f}')") for f in forms]))
    n, distinct, replaced, real = out.agg(F.count("*"), F.countDistinct("text"), F.sum("n"), F.count("real")).first()
    assert n == distinct == replaced == real


@pytest.mark.parametrize("form", ["ssn", "ip", "phone", "card"])
def test_numbers_of_a_format_never_meet(spark, form):
    """20 000 neighbouring values."""
    n = F.lpad(F.col("id").cast("string"), 5, "0")
    of = {
        "ssn": F.concat(F.lit("66"), F.substring(n, 1, 1), F.lit("-"), F.substring(n, 2, 2), F.lit("-00"), F.substring(n, 4, 2)),
        "ip": F.expr("concat_ws('.', '10', id % 7, id div 200, id % 200)"),
        "phone": F.concat(F.lit("+44 20 555 "), n),
        "card": F.concat(F.lit("4111 1111 111"), F.substring(n, 1, 1), F.lit(" "), F.substring(n, 2, 4)),
    }[form]
    texts = spark.range(20_000).select(of.alias("text")).distinct()
    out = pii.pseudonymise(texts, "key", "n")
    total, distinct, replaced = out.agg(F.count("*"), F.countDistinct("text"), F.sum("n")).first()
    assert total == distinct and replaced >= {"ssn": 15_000, "ip": 20_000, "phone": 20_000, "card": 2000}[form]


LONG = 1 << 20
VERY_LONG = {
    "labels": ("x a@b" + ".c" * LONG, 1), "local": ("a." * LONG + "@b.c", 1), "ats": ("a@" * LONG, 0), "digits": ("1" * LONG, 0), "hex": ("a1" * LONG, 1), "hex to a letter": ("a1" * LONG + "g", 0),
    "key": ("sk-" + "Z" * LONG, 1), "dots": ("a@b.c" + "." * LONG, 1), "addresses": ("1.2.3.4 " * (LONG // 8), LONG // 8), "steps": ("1." * LONG, 0), "dates": ("13/03/2001 " * (LONG // 11), LONG // 11),
    "ssns": ("123-45-6789 " * (LONG // 12), LONG // 12), "dashes": ("1-" * LONG, 0), "phones": ("+1 (017) 555-7713 " * (LONG // 18), LONG // 18), "plus": ("+1" * LONG, 0), "cards": ("4111 1111 1111 1111 " * (LONG // 20), LONG // 20),
    "groups": ("4111 " * (LONG // 5), 0), "mails": ("a@b.cd " * (LONG // 7), LONG // 7), "hyphens": ("a@" + "-." * LONG, 1), "areas": ("(123) " * (LONG // 6), 0),
}


def test_very_long_personal_strings(spark):
    """A megabyte or two of each form, and of what begins like one, neither ends the JVM nor takes long."""
    texts = spark.createDataFrame([(k, t) for k, (t, _) in VERY_LONG.items()], "doc_id string, text string")
    got = {r["doc_id"]: r["n"] for r in pii.pseudonymise(texts, "key", "n").select("doc_id", "n", F.length("text")).collect()}
    assert got == {k: n for k, (_, n) in VERY_LONG.items()}


def test_feistel_is_a_permutation(spark):
    expr = pii._digits("k", "'t'", "lpad(cast(id as string), 3, '0')")
    assert sorted(r["x"] for r in spark.range(1000).select(F.expr(expr).alias("x")).collect()) == [f"{i:03}" for i in range(1000)]


def test_blocks_hold_whole_rows():
    import pyarrow as pa

    column = pa.array(["ab", None, "", "c" * 100, "d"], pa.string())
    got = [b.text(i).decode() for b in blocks(column, 10) for i in range(b.hi - b.lo)]
    assert got == ["ab", "", "", "c" * 100, "d"]
    assert [b.text(i) for b in blocks(column.slice(2, 2), 10) for i in range(b.hi - b.lo)] == [b"", b"c" * 100]
    assert isinstance(next(iter(blocks(column))), Block)
