"""The corpus operators: brute force, round trips, held-out accuracy, and defined results for odd inputs."""

from __future__ import annotations

import base64
import hashlib
import itertools
import random
import re
import zlib

import numpy as np
from gridpull import _tokenizer_assets as P
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from gridpull.llm import bpe, exact_dedup, kneser_ney, line_dedup, near_dedup, packing, quality_lm, quality_rules, queries, sharding, toxicity, warc
from gridpull.operators.graph import union_find
from tests.oracle import connect, same

COLUMNS = "doc_id long, text string, lang string, rid long, digest string, n long, word string, cluster int"


def frame(spark, rows):
    """Documents with extra columns whose names the operators use inside."""
    return spark.createDataFrame([(i, t, lang, 1, "d", 2, "w", 3) for i, t, lang in rows], COLUMNS)


LONG = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon "
ODD = [(1, None, "en"), (2, "", "en"), (3, " \n\t", None), (4, LONG * 4, "en"), (4, LONG * 4, "en"), (None, LONG * 4, "en"), (5, "word " * 3000, "xx"), (6, "é" * 5000, "en"), (7, "a\x02b\x03c 🙂 " * 30, "en")]


@pytest.fixture(scope="module")
def odd(spark):
    return frame(spark, ODD)


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


@pytest.fixture(scope="module")
def labels(spark, sf):
    return spark.read.parquet(f"{sf}/labels.parquet")


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_query_matches_sql(spark, sf, name):
    same(queries.queries()[name](spark, sf), connect(sf), queries.oracle_sql()[name])


def test_ten_queries():
    assert sorted(int(re.match(r"op(\d+)_", n)[1]) for n in queries.queries()) == list(range(1, 11))


# exact dedup


def test_cuckoo_index_against_a_dict():
    rng, index, plain = random.Random(1), exact_dedup.CuckooIndex(4), {}
    for i in range(6000):
        key = b"%d" % rng.randrange(2500)
        if rng.random() < 0.3:
            assert index.delete(key) == (plain.pop(key, None) is not None)
        else:
            index.insert(key, i)
            plain[key] = i
    assert dict(index.items()) == plain and index.size == len(plain)
    assert all(index.get(b"%d" % k) == plain.get(b"%d" % k) for k in range(2600))


def test_exact_copies_of_odd_rows(odd):
    rows = exact_dedup.copies(odd).collect()
    assert len(rows) == len(ODD)
    empty = [r for r in rows if r.doc_id in (1, 2, 3)]
    assert {r.keep_id for r in empty} == {3} and all(r.group_size == 3 for r in empty)
    again = [r for r in rows if r.doc_id in (4, None)]
    assert all(r.keep_id == 4 and r.group_size == 3 for r in again) and sum(r.kept for r in again) == 1
    kept = exact_dedup.drop_copies(odd)
    assert kept.columns == odd.columns and kept.count() == sum(r.kept for r in rows)
    assert exact_dedup.copies(odd.limit(0)).count() == 0


def test_longest_then_smallest_stays(spark):
    d = frame(spark, [(9, "a b", ""), (3, "ab", ""), (5, "a  b", ""), (7, "a\n\nb", "")])
    assert {r.keep_id for r in exact_dedup.copies(d).collect()} == {5}


# quality rules


def brute_counts(t):
    w = re.findall(r"[^\x20\x09-\x0D]+", t or "")
    grams = list(zip(w, w[1:], w[2:], strict=False))
    inside = set()
    for i, g in enumerate(grams):
        if grams.count(g) > 1:
            inside |= {i, i + 1, i + 2}
    lines = [x for x in (t or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t or "")), len(lines) - len(set(lines)), len(inside)


@given(st.text(alphabet="ab#*\n \t\x0b é|", max_size=120))
@settings(max_examples=150, deadline=None)
def test_base_counts(text):
    c = quality_rules.look(text).counts
    assert (c.n_words, c.word_chars, c.n_symbols, c.n_dup_lines, c.n_repeat_words) == brute_counts(text)


def test_order_of_rules_changes_no_verdict(docs):
    texts = [r.text for r in docs.select("text").collect()]
    names = list(quality_rules.RULES)
    verdict = [quality_rules.judge(t, names)[6] for t in texts]
    for seed in range(3):
        random.Random(seed).shuffle(names)
        assert [quality_rules.judge(t, names)[6] for t in texts] == verdict
    assert sorted(n for n, _, _ in quality_rules.measure(texts)) == sorted(names)


def test_rules_on_odd_rows(odd):
    rows = quality_rules.verdicts(odd).collect()
    assert len(rows) == len(ODD) and not any(r.kept for r in rows if r.doc_id in (1, 2, 3, 5, 6))
    assert quality_rules.keep_good(odd).columns == odd.columns and quality_rules.verdicts(odd.limit(0)).count() == 0


# byte-level BPE


@pytest.fixture(scope="module")
def coder():
    return bpe.load(P.path("byte_bpe_50k.tiktoken"), P.PATTERN)


@pytest.fixture(scope="module")
def reference(coder):
    import tiktoken

    return tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=coder.ranks, special_tokens={})


def test_perfect_hash_is_minimal(coder):
    assert sorted(coder.hash.slot_key) == list(range(len(coder.ranks)))
    assert all(coder.whole(k) == r for k, r in list(coder.ranks.items())[::37])
    assert coder.whole("surely not a token of this list".encode()) is None


@given(st.text(max_size=60))
@settings(max_examples=200, deadline=None)
def test_bpe_like_the_reference(coder, reference, text):
    assert coder.encode(text) == reference.encode_ordinary(text)
    assert coder.decode(coder.encode(text)) == text.encode()


def test_bpe_of_one_long_word(coder, reference):
    text = "abcab" * 20_000
    assert coder.encode(text) == reference.encode_ordinary(text)


def test_bpe_of_odd_rows(odd, reference):
    rows = bpe.coded(odd, P.path("byte_bpe_50k.tiktoken"), P.PATTERN).collect()
    assert len(rows) == len(ODD)
    want = sorted((str(i), len(reference.encode_ordinary(t or "")), hashlib.sha256((t or "").encode()).hexdigest()) for i, t, _ in ODD)
    assert sorted((str(r.doc_id), r.n_tokens, r.decoded_sha256) for r in rows) == want


# packing


def check_packing(rows, ids):
    """Every id in one piece, sequences gapless and short enough; the share of padding."""
    by_doc, by_sequence = {}, {}
    for r in rows:
        by_doc.setdefault(r.doc_id, []).append(r)
        by_sequence.setdefault(r.sequence_id, []).append(r)
    assert set(by_doc) == set(ids)
    for d, own in by_doc.items():
        at = 0
        for r in sorted(own, key=lambda r: r.start):
            assert r.start == at and r.doc_tokens == len(ids[d]) and zlib.crc32(ids[d][at : at + r.length].tobytes()) == r.ids_crc32
            at += r.length
        assert at == len(ids[d])
    padding = 0
    for own in by_sequence.values():
        at = 0
        for r in sorted(own, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert 0 < at <= 1024
        padding += 0 if at & (at - 1) == 0 else 1024 - at
    return padding / max(1, sum(map(len, ids.values())))


def test_packing_by_the_tokenizer_library(spark, docs):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(P.path("byte_bpe_50k.json"))
    ids = {r.doc_id: np.array([*t.encode(r.text or "", add_special_tokens=False).ids, 0], "<u4") for r in docs.collect()}
    rows = packing.packed(docs.coalesce(1), P.path("byte_bpe_50k.json")).collect()
    assert check_packing(rows, ids) < 0.02


@given(st.lists(st.integers(1, 3000), max_size=40))
@settings(max_examples=100, deadline=None)
def test_packer_places_every_token_once(lengths):
    packer, seen = packing.Packer(), {}
    windows = [w for i, n in enumerate(lengths) for w in packer.add(i, n)]
    windows += list(packer.pack())
    assert all(sum(p[2] for p in w[1]) in packing.TIERS for w in windows)
    windows += list(packer.rest())
    for _, pieces in windows:
        assert 0 < sum(p[2] for p in pieces) <= 1024
        for d, start, n in pieces:
            seen.setdefault(d, []).append((start, n))
    for i, n in enumerate(lengths):
        at = 0
        for start, size in sorted(seen[i]):
            assert start == at
            at += size
        assert at == n


def test_special_tokens_like_the_library(spark):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(P.path("byte_bpe_50k.json"))
    texts = ["<|endoftext|> hi", "a <|endoftext|>  b<|endoftext|><|endoftext|>", "<|endoftext", "x\n<|endoftext|>\n\n y", ""]
    rows = packing.packed(frame(spark, [(i, x, "en") for i, x in enumerate(texts)]), P.path("byte_bpe_50k.json"), with_ids=True).collect()
    for i, x in enumerate(texts):
        own = sorted((r.start, list(r.ids)) for r in rows if r.doc_id == i)
        assert [k for _, ids in own for k in ids] == [*t.encode(x, add_special_tokens=False).ids, 0]


@given(st.lists(st.sampled_from([1024, 1024, 512, 256, 128, 700]), max_size=900))
@settings(max_examples=60, deadline=None)
def test_step_groups_are_balanced(lengths):
    steps, found = packing.StepGroups(1024, 1 << 14), {}
    tier = lambda n: n if n in packing.TIERS else 1024
    for group, n in [x for n in lengths for x in steps.add(tier(n), n, n)]:
        found.setdefault(group, []).append(n)
    full = len(found)
    assert all(len({tier(n) for n in own}) == 1 and sum(own) > (1 << 14) - 1024 for own in found.values())
    for group, n in steps.rest():
        found.setdefault(group, []).append(n)
    left = [sum(found[g]) for g in found if g >= full]
    assert sum(map(sum, found.values())) == sum(lengths) and all(sum(own) <= 1 << 14 for own in found.values())
    assert not left or max(left) - min(left) <= 1024


def test_packing_odd_rows(odd):
    rows = packing.packed(odd, P.path("byte_bpe_50k.json")).collect()
    assert sum(r.length for r in rows if r.doc_id == 1) == 1 and {r.doc_id for r in rows} == {i for i, _, _ in ODD}
    assert packing.packed(odd.limit(0), P.path("byte_bpe_50k.json")).count() == 0


# Kneser-Ney


def test_gram_hashes_agree():
    g = kneser_ney.Grams(["ab", "c"], 3)
    assert kneser_ney.hash_strings(["\x02\x02a", "\x02ab", "ab\x03", "\x02\x02c", "\x02c\x03"]).tolist() == g.hashes(3).tolist()


def brute_kn(words, order, corpus):
    """Interpolated modified Kneser-Ney of n-grams of ``corpus`` words, by plain dictionaries."""
    grams = lambda ws: [("\x02" * (order - 1) + w + "\x03")[i : i + order] for w in ws for i in range(len(w) + 1)]
    every = set(grams(corpus))
    counts = {order: dict.fromkeys(every, 0)}
    for g in grams(words):
        counts[order][g] += 1
    for k in range(order - 1, 0, -1):
        counts[k] = {}
        for g, n in counts[k + 1].items():
            counts[k][g[1:]] = counts[k].get(g[1:], 0) + (n > 0)
    p = {}
    for k in range(1, order + 1):
        c = counts[k]
        d = (0.0, *kneser_ney.discounts(*(sum(n == i for n in c.values()) for i in (1, 2, 3, 4))))
        total, left = {}, {}
        for g, n in c.items():
            total[g[:-1]] = total.get(g[:-1], 0) + n
            left[g[:-1]] = left.get(g[:-1], 0) + d[min(n, 3)]
        p[k] = {}
        for g, n in c.items():
            below = p[k - 1][g[1:]] if k > 1 else 1 / (len(c) + 1)
            t = total[g[:-1]]
            p[k][g] = (n - d[min(n, 3)]) / t + left[g[:-1]] / t * below if t else below
    return p[order]


def test_count_joins_by_brute_force(spark):
    trusted, other = ["the cat sat on the mat", "a cat and a hat"], ["the bat spat §§"]
    d = spark.createDataFrame([(i, t, i < 2) for i, t in enumerate([*trusted, *other])], "doc_id long, text string, trusted boolean")
    quality_lm.ship(spark)
    found = {r.gram: r.logp for r in quality_lm.probabilities(quality_lm.corpus_grams(d)).collect()}
    want = brute_kn(" ".join(trusted).split(), quality_lm.ORDER, " ".join(trusted + other).split())
    assert set(found) == set(want)
    assert all(abs(np.log(want[g]) - found[g]) < 1e-9 for g in want)


def test_grams_run_across_words(spark):
    trusted, other = ["the cat sat  on the mat", "a cat and\na hat"], ["the bat spat §§", " ", None]
    d = spark.createDataFrame([(i, t, i < 2) for i, t in enumerate([*trusted, *other])], "doc_id long, text string, trusted boolean")
    quality_lm.ship(spark)
    found = {r.gram: r.logp for r in quality_lm.probabilities(quality_lm.running_grams(d)).collect()}
    units = [" ".join(t.split()) for t in [*trusted, other[0]]]
    want = brute_kn(units[:2], quality_lm.ORDER, units)
    assert set(found) == set(want) and "cat s" in found
    assert all(abs(np.log(want[g]) - found[g]) < 1e-9 for g in want)


@given(st.lists(st.text(alphabet="ab cé", max_size=40), max_size=6), st.integers(1, 20))
@settings(max_examples=100, deadline=None)
def test_pieces_lose_no_gram(units, most):
    whole = [[("\x02" * 4 + u + "\x03")[i : i + 5] for i in range(len(u) + 1)] if u else [] for u in units]
    own = [[] for _ in units]
    for pieces, owners in kneser_ney.runs(units, 5, most):
        assert sum(len(p) - 4 for p in pieces) <= most
        for p, i in zip(pieces, owners, strict=True):
            own[i] += [p[k : k + 5] for k in range(len(p) - 4)]
    assert own == whole


def test_order_of_words_counts(spark):
    text = "one word follows another in the order that a language gives them"
    shuffled = " ".join(random.Random(1).sample(text.split(), 12))
    d = spark.createDataFrame([(1, text, "en"), (2, shuffled, "en")], "doc_id long, text string, lang string")
    found = {r.doc_id: r.perplexity for r in quality_lm.perplexities(d, spark.createDataFrame([(1, 1, 0)], "doc_id long, quality int, toxic int")).collect()}
    assert found[2] > 1.2 * found[1]


def test_quality_keeps_good_documents(docs, labels):
    kept = quality_lm.classified(docs, labels).join(labels, "doc_id").groupBy("quality").agg(F.avg(F.col("kept").cast("double")).alias("k")).collect()
    share = {r.quality: r.k for r in kept}
    assert share[1] > 0.95 and share[0] < 0.6


def test_blocks_and_broadcast_give_the_same(docs, labels):
    a = {r.doc_id: r.perplexity for r in quality_lm.perplexities(docs, labels).collect()}
    b = {r.doc_id: r.perplexity for r in quality_lm.perplexities(docs, labels, broadcast_grams=0).collect()}
    assert a.keys() == b.keys() and all(abs(a[k] - b[k]) < 1e-6 * a[k] for k in a if a[k])


def test_quality_of_odd_rows(spark, odd):
    labels = spark.createDataFrame([(4, 1, 0), (4, None, 0), (None, 1, 1)], "doc_id long, quality int, toxic int")
    rows = quality_lm.classified(odd, labels).collect()
    assert len(rows) == len(ODD) and all(r.perplexity is None and not r.kept for r in rows if r.doc_id in (1, 2, 3))
    assert all(r.kept for r in rows if r.doc_id == 4)
    assert quality_lm.classified(odd, labels.limit(0)).where("kept").count() == 6
    assert quality_lm.classified(odd.limit(0), labels).count() == 0


# toxicity


def toxic_set(n, seed):
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice(("ka", "lo", "mi", "tu", "re", "no")) for _ in range(rng.randint(1, 4)))
    rows = []
    for i in range(n):
        words = [word() for _ in range(rng.randint(20, 200))]
        bad = i % 6 == 0
        if bad:
            for _ in range(max(2, len(words) // 40)):
                words[rng.randrange(len(words))] = rng.choice(("grobar", "zokk", "vexil"))
        rows.append((i, " ".join(words), int(bad)))
    return rows


def test_toxicity_on_held_out_rows(spark):
    rows = toxic_set(900, 5)
    docs = spark.createDataFrame([(i, t) for i, t, _ in rows], "doc_id long, text string")
    labels = spark.createDataFrame([(i, y) for i, _, y in rows], "doc_id long, toxic int")
    found = {r.doc_id: r for r in toxicity.scored(docs, labels).collect()}
    held = [(found[i], y) for i, _, y in rows if zlib.crc32(str(i).encode()) % 5 == 0]
    assert all(r.held_out for r, _ in held) and len(held) > 100
    assert sum(r.predicted == y for r, y in held) / len(held) > 0.95
    assert all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5) for r in found.values())
    assert toxicity.drop_toxic(docs, labels).count() == sum(not r.predicted for r in found.values())


def test_held_out_labels_are_never_learnt(spark):
    rows = toxic_set(600, 6)
    docs = spark.createDataFrame([(i, t) for i, t, _ in rows], "doc_id long, text string")
    flip = lambda i, y: 1 - y if zlib.crc32(str(i).encode()) % 5 == 0 else y
    a = toxicity.train(docs, spark.createDataFrame([(i, y) for i, _, y in rows], "doc_id long, toxic int"))
    b = toxicity.train(docs, spark.createDataFrame([(i, flip(i, y)) for i, _, y in rows], "doc_id long, toxic int"))
    texts = [t for _, t, _ in rows]
    assert np.allclose(toxicity.scorer(a)(texts), toxicity.scorer(b)(texts))


def test_toxicity_without_labels_and_on_odd_rows(spark, odd):
    none = spark.createDataFrame([(4, None)], "doc_id long, toxic int")
    rows = toxicity.scored(odd, none).collect()
    assert len(rows) == len(ODD) and all(r.score == 0 and r.predicted == 0 for r in rows)
    assert toxicity.scored(odd.limit(0), none).count() == 0


def test_long_runs_are_judged_to_their_end():
    assert toxicity.words_of("X" * 450 + "_zokk y y") == ["x" * 200, "x" * 200, "x" * 50 + "_zokk", "y", "y"]


def test_toxic_word_behind_200_characters(spark):
    rows = toxic_set(900, 5)
    model = toxicity.train(spark.createDataFrame([(i, t) for i, t, _ in rows], "doc_id long, text string"), spark.createDataFrame([(i, y) for i, _, y in rows], "doc_id long, toxic int"))
    clean, toxic = toxicity.scorer(model)(["kalomi" * 50, ("kalomi" * 50)[:200] + "grobar" * 20])
    assert toxic > clean


# near dedup


def test_registers_estimate_probability_jaccard():
    rng, hashes = np.random.default_rng(1), near_dedup._WordHash()
    gap = []
    for _ in range(40):
        w = [str(x) for x in rng.integers(0, 10**6, 150)]
        v = list(w)
        for i in rng.integers(0, 150, 6):
            v[i] = f"x{i}"
        a, b = near_dedup.shingles(w, hashes), near_dedup.shingles(v + v[:30], hashes)
        s = near_dedup.signatures([a, b])
        gap.append(near_dedup.similarity(a, b) - (s[0] == s[1]).mean())
    assert abs(np.mean(gap)) < 0.03 and np.std(gap) < 0.08


def test_similarity_by_definition():
    a, b = {1: 2.0, 2: 1.0, 3: 1.0}, {1: 1.0, 2: 3.0, 4: 1.0}
    want = sum(1 / sum(max(a.get(e, 0) / a[d], b.get(e, 0) / b[d]) for e in a.keys() | b.keys()) for d in a.keys() & b.keys())
    pack = lambda s: (np.array(sorted(s), np.uint64), np.array([s[k] for k in sorted(s)]))
    assert abs(near_dedup.similarity(pack(a), pack(b)) - want) < 1e-12
    assert near_dedup.similarity(pack(a), pack(a)) == pytest.approx(1.0)


def brute_classes(texts):
    hashes = near_dedup._WordHash()
    sets = [near_dedup.shingles((t or "").lower().split(), hashes) for t in texts]
    edges = [(j, i) for i in range(len(sets)) for j in range(i) if near_dedup.similarity(sets[j], sets[i]) >= near_dedup.SIMILARITY]
    return union_find(edges, range(len(sets)))


def near_rows(seed=3):
    rng = random.Random(seed)
    rows = []
    for g in range(12):
        base = [str(rng.randrange(10**6)) for _ in range(120)]
        for _ in range(rng.choice((1, 2, 3, 12))):
            own = list(base)
            for _ in range(rng.randrange(6)):
                own[rng.randrange(120)] = str(rng.randrange(10**6))
            rows.append(" ".join(own))
    rng.shuffle(rows)
    return rows


def test_near_classes_by_brute_force(spark):
    texts = [*near_rows(), "one two", "one two", "", None, "ONE  two"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    want = brute_classes(texts)
    found = {r.doc_id: r for r in near_dedup.classes(docs).collect()}
    assert {i: r.class_id for i, r in found.items()} == want
    assert sum(r.kept for r in found.values()) == len(set(want.values()))
    assert sorted(r.doc_id for r in near_dedup.drop_near(docs).collect()) == sorted(set(want.values()))


def test_links_across_classes_are_found_in_blocks():
    texts = near_rows(8)[:40]
    hashes = near_dedup._WordHash()
    registers = near_dedup.signatures([near_dedup.shingles(t.split(), hashes) for t in texts])
    n = np.arange(len(texts))
    links = near_dedup.links_across(n, n, np.zeros(len(n), int), registers, texts)
    assert union_find(links, range(len(n))) == brute_classes(texts)
    half = near_dedup.links_across(n, n, (n % 2).astype(int), registers, texts)
    assert all(a % 2 != b % 2 for a, b in half)


def test_near_on_odd_rows(odd):
    rows = near_dedup.classes(odd).collect()
    assert len(rows) == len(ODD) and len({r.class_id for r in rows if r.doc_id in (1, 2, 3)}) == 1
    assert {r.class_id for r in rows if r.doc_id in (4, None)} == {4}
    assert near_dedup.drop_near(odd).columns == odd.columns and near_dedup.classes(odd.limit(0)).count() == 0


# line dedup


def brute_lines(rows):
    places = [(i, k, frozenset(re.findall(r"[^\x20\x09-\x0D]+", line.lower()))) for i, t in rows for k, line in enumerate((t or "").split("\n"))]
    gone = set()
    for a, (i, k, s) in enumerate(places):
        if len(s) >= line_dedup.LEAST_WORDS and any(len(z) >= line_dedup.LEAST_WORDS and 5 * len(s & z) >= 4 * len(s | z) for _, _, z in places[:a]):
            gone.add((i, k))
    return gone


@pytest.mark.parametrize("seed", [1, 2])
def test_lines_by_brute_force(spark, seed):
    rng = random.Random(seed)
    words = [f"w{i}" for i in range(60)]
    base = [" ".join(rng.sample(words, rng.randint(3, 20))) for _ in range(25)]

    def line():
        own = rng.choice(base).split(" ")
        for _ in range(rng.randrange(4)):
            own[rng.randrange(len(own))] = rng.choice(words)
        return rng.choice((" ", "\t", " \r", "\x0b\f")).join(own)

    rows = [(i, "\n".join(line() for _ in range(rng.randrange(1, 8)))) for i in range(40)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    found = {(r.doc_id, k) for r in line_dedup.removals(docs).collect() for k in map(int, filter(None, r.removed_lines.split(",")))}
    assert found == brute_lines(rows) and found
    want = {i: "\n".join(x for k, x in enumerate(t.split("\n")) if (i, k) not in found) for i, t in rows}
    assert {r.doc_id: r.text for r in line_dedup.cleaned(docs).collect()} == want


def starts(merged, run):
    """Where the first run of common words starts in either set; words of one set alone are named by it."""
    for k in range(len(merged) - run + 1):
        if merged[k : k + run] == ["both"] * run:
            return tuple(sum(x in ("both", own) for x in merged[:k]) for own in "ab")
    return None


@pytest.mark.parametrize("d", [1, 2, 3])
def test_first_run_lies_in_the_prefix(d):
    """Every order of the words of two similar sets that differ in d words: the first common run starts in the prefix of both."""
    least = (9 * d - d + 1) // 2  # common words, so that 9 d <= n + m
    for common in range(least, least + 3):
        for where in itertools.combinations(range(common + d), d):
            for owners in itertools.product("ab", repeat=d):
                merged = ["both"] * (common + d)
                for k, own in zip(where, owners, strict=True):
                    merged[k] = own
                sizes = [common + owners.count(own) for own in "ab"]
                small = sorted(sizes) == list(line_dedup.PAIRED)
                share, found = (2, starts(merged, 2)) if small else (3, starts(merged, 3))
                assert found and all(i <= n * share // 5 for i, n in zip(found, sizes, strict=True)), merged


def test_short_lines_take_part(spark):
    rng = random.Random(4)
    rows = [(i, "\n".join(" ".join(rng.sample("abcdefgh", rng.randint(0, 6))) for _ in range(6))) for i in range(12)]
    rows += [(90, "one two three four"), (91, "four one two three five"), (92, "six seven"), (93, "seven " * 100 + "six"), (94, "")]
    places = [(i, k, frozenset(line.split())) for i, t in rows for k, line in enumerate(t.split("\n"))]
    want = {(i, k) for a, (i, k, s) in enumerate(places) if any(s and 5 * len(s & z) >= 4 * len(s | z) for _, _, z in places[:a])}
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    found = {(r.doc_id, k) for r in line_dedup.removals(docs, least_words=1).collect() for k in map(int, filter(None, r.removed_lines.split(",")))}
    assert found == want and {(91, 0), (93, 0)} <= found


@pytest.mark.parametrize("low", [0, 1 << 50])
def test_pairs_of_a_crowd_are_not_listed(spark, monkeypatch, low):
    """Sets that are similar to many of a crowd, but not to the first ones, meet a few of them only; large ids leave no room beside the places."""
    rng = random.Random(11)
    base = [f"w{i}" for i in range(45)]

    def variant(k, n):
        gone = rng.sample(base, n)
        return " ".join(f"x{k}y{w}" if w in gone else w for w in base)

    rows = [(low + k, variant(k, 6 if k < 10 else 1 if k < 70 else 4)) for k in range(130)]
    written, materialise = {}, line_dedup.materialise

    def watched(df, name, *more, **options):
        out = materialise(df, name, *more, **options)
        written[name] = out.count() if name == "rest_pairs" else 0
        return out

    monkeypatch.setattr(line_dedup, "materialise", watched)
    found = {(r.doc_id, 0) for r in line_dedup.removals(spark.createDataFrame(rows, "doc_id long, text string")).collect() if r.n_removed}
    assert found == brute_lines(rows) and len(found) > 100
    assert written["rest_pairs"] < 10 * len(rows)


def test_classes_and_links_of_lines_by_brute_force(spark):
    rng = random.Random(7)
    base = [rng.sample([f"w{i}" for i in range(40)], rng.randint(2, 12)) for _ in range(8)]
    line = lambda: " ".join([w for w in rng.choice(base) if rng.random() > 0.05] + rng.choice([[], [f"w{rng.randrange(40)}"]]))
    rows = [(i, "\n".join(line() for _ in range(4))) for i in range(15)] + [(20, None), (21, "")]
    places = [((i, k), frozenset(x.split())) for i, t in rows for k, x in enumerate((t or "").split("\n")) if x.split()]
    sets = {}
    for place, s in places:
        sets.setdefault(s, place)
    near = {s: [z for z in sets if z != s and 5 * len(s & z) >= 4 * len(s | z)] for s in sets}
    head = union_find([(sets[s], sets[z]) for s in sets for z in near[s]], sets.values())
    want = {(*place, *head[sets[s]], len(near[s])) for place, s in places}
    found = line_dedup.linked(spark.createDataFrame(rows, "doc_id long, text string"), least_words=1).collect()
    assert {(r.doc_id, r.line_no, r.class_doc, r.class_line, r.n_links) for r in found} == want
    assert max(len(z) for z in near.values()) > 2 and all(r.class_lines == sum(q.class_doc == r.class_doc and q.class_line == r.class_line for q in found) for r in found)


def test_links_of_odd_rows(odd):
    rows = line_dedup.linked(odd).collect()
    assert {r.n_links for r in rows} == {0} and len([r for r in rows if r.doc_id in (4, None)]) == 3
    assert {r.class_lines for r in rows if r.doc_id in (4, None)} == {3}
    assert line_dedup.linked(odd.limit(0)).count() == 0


def test_lines_run_no_python(spark, odd):
    plan = line_dedup.removals(odd)._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|Arrow", plan)


def test_lines_of_odd_rows(odd):
    rows = line_dedup.removals(odd).collect()
    assert len(rows) == len(ODD) and sum(r.n_lines for r in rows) == len(ODD) + 1
    assert sum(r.n_removed for r in rows if r.doc_id in (4, None)) == 2
    assert line_dedup.removals(odd.limit(0)).count() == 0


# sharding


def test_shards_keep_every_row_and_versions(spark, docs, tmp_path):
    store = sharding.Store(spark, f"file://{tmp_path}/s")
    for k in range(3):
        store.append(docs.where(F.col("doc_id") % 3 == k), shard_rows=20)
    before = store.version()
    assert before == 3 and all(s.merges == 0 for s in store.shards())
    small = len(store.shards())
    version = store.compact(target=1 << 18, schema=docs.schema)
    assert version > before and len(store.shards()) < small
    assert store.read(version, docs.schema).drop("_shard").exceptAll(docs).count() == 0
    assert store.read(before, docs.schema).count() == docs.count() == store.read(version, docs.schema).count()
    assert not sharding.plan(store.shards(), 1 << 18)
    store.vacuum()
    assert store.read(schema=docs.schema).count() == docs.count() and store.version() == version


def test_vacuum_keeps_what_a_writer_has_not_committed(spark, tmp_path):
    store = sharding.Store(spark, f"file://{tmp_path}/s")
    rows = spark.range(40).repartition(4)
    store.append(rows, 10)
    store.compact(1 << 18, fanout=2, schema=rows.schema)
    other = tmp_path / "s" / "data" / "of-another-writer"
    rows.write.parquet(f"file://{other}")
    store.vacuum()
    assert spark.read.parquet(f"file://{other}").count() == 40 and store.read(schema=rows.schema).count() == 40
    assert len(list((tmp_path / "s" / "data").glob("*/part-*"))) == len(store.shards()) + len(list(other.glob("part-*")))
    store.vacuum(orphan_hours=1.0)
    assert other.exists()
    store.vacuum(orphan_hours=-1.0)
    assert not other.exists() and store.read(schema=rows.schema).count() == 40


def test_a_version_is_committed_once(spark, tmp_path):
    store = sharding.Store(spark, f"file://{tmp_path}/s")
    assert store.commit(0, []) == 1
    with pytest.raises(sharding.Conflict):
        store.commit(0, [])
    assert store.shards() == [] and store.version() == 1


def test_runs_are_of_similar_size():
    shards = [sharding.Shard(f"data/a/part-{i}", size, 0) for i, size in enumerate([100_000] * 9 + [5_000_000] * 2 + [60_000_000])]
    runs = sharding.plan(shards, 64 << 20)
    assert len(runs) == 1 and len(runs[0]) == 9


def test_sharding_odd_rows(odd):
    assert sharding.sharded(odd).count() == len(ODD) and sharding.sharded(odd.limit(0)).count() == 0


# WARC


def test_archives_round_trip(spark, sf):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    own = {r.page_id: r.html.encode() for r in pages.collect()}
    rows = warc.archived(pages).collect()
    assert len(rows) == len(own)
    for r in rows:
        assert r.payload_bytes == len(own[r.page_id]) and r.payload_digest == base64.b32encode(hashlib.sha1(own[r.page_id]).digest()).decode()


def test_equal_payloads_are_revisits(spark):
    rows = [(3, "u", "same"), (2, None, "same"), (2, "u", "same"), (5, "v", None), (4, "w", ""), (None, "w", "same"), (7, "x", "é" * 300_000)]
    found = warc.archived(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()
    assert len(found) == len(rows)
    kinds = sorted((str(r.page_id), r.record_type, r.refers_to) for r in found)
    assert kinds == sorted([("3", "revisit", 2), ("2", "response", None), ("2", "revisit", 2), ("5", "revisit", 4), ("4", "response", None), ("None", "revisit", 2), ("7", "response", None)], key=lambda x: (x[0], x[1], x[2] or 0))
    least = warc.archived(spark.createDataFrame(rows, "page_id long, url string, html string"), least=5).collect()
    assert {r.record_type for r in least} == {"response"}
    assert warc.archived(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_bundles_are_plain_zstandard(tmp_path):
    import zstandard

    w = warc.BundleWriter(f"file://{tmp_path}", frame_bytes=200)
    records = [warc.record(i, i, "u", b"x" * 50, None) for i in range(20)]
    places = [w.add(r) for r in records]
    w.close()
    raw = (tmp_path / w.name).read_bytes()
    with zstandard.ZstdDecompressor().stream_reader(raw, read_across_frames=True) as z:
        assert z.read() == b"".join(records)
    reader = warc.BundleReader(f"file://{tmp_path}", w.name)
    assert len(reader.frames) > 1
    for (frame, offset), data in reversed(list(zip(places, records, strict=True))):
        assert reader.record(frame, offset)[: len(data)] == data
    reader.close()


# pipeline


def test_pipeline_by_stages(spark, sf, docs, labels):
    import corpus_pipeline as c

    assert [n for n, _ in c.STAGES] == ["quality_rules", "toxicity", "exact_dedup", "near_dedup", "packing"]
    now = docs
    want = [r for r in docs.collect() if quality_rules.judge(r.text, list(quality_rules.RULES))[6]]
    for k, (name, stage) in enumerate(c.STAGES[:-1]):
        out = stage(spark, now, sf)
        assert out.columns == docs.columns
        rows = out.collect()
        if k == 1:
            score = toxicity.scorer(toxicity.train(now, labels))([r.text for r in want])
            want = [r for r, s in zip(want, score, strict=True) if s < 0.5]
        elif k == 2:
            best = {}
            for r in want:
                key = r.text.translate({ord(x): None for x in exact_dedup.WHITE})
                best[key] = min(best.get(key, (0, 1 << 60)), (-len(r.text), r.doc_id))
            ids = {v[1] for v in best.values()}
            want = [r for r in want if r.doc_id in ids]
        elif k == 3:
            want = sorted(want, key=lambda r: r.doc_id)
            want = [want[i] for i in sorted(set(brute_classes([r.text for r in want]).values()))]
        assert {r.doc_id for r in rows} == {r.doc_id for r in want}, name
        now = spark.createDataFrame(rows, docs.schema)
    packed = c.run(spark, sf)
    assert {r.doc_id for r in packed.select("doc_id").distinct().collect()} == {r.doc_id for r in want}


def test_step_groups_are_of_one_tier_and_partition(spark, docs):
    rows = packing.packed(docs.repartition(6), P.path("byte_bpe_50k.json")).collect()
    groups = {}
    for r in rows:
        groups.setdefault(r.step_group, {}).setdefault(r.sequence_id, r.sequence_tokens)
    for own in groups.values():
        assert len({s >> 40 for s in own}) == 1 and sum(own.values()) <= packing.STEP_TOKENS


@given(st.integers(4, 40), st.integers(0, 12), st.integers(0, 12), st.randoms(use_true_random=False))
@settings(max_examples=400, deadline=None)
def test_similar_sets_share_neighbours_in_their_prefixes(n, less, more, rng):
    words = rng.sample(range(200), n + more)
    a, b = sorted(words[:n]), sorted(words[min(less, n - 1) :])
    if len(b) < 4 or a == b or 5 * len(set(a) & set(b)) < 4 * len(set(a) | set(b)):
        return
    pairs = lambda s: set(list(zip(s, s[1:], strict=False))[: min(2 * len(s) // 5 + 1, len(s) - 1)])
    assert pairs(a) & pairs(b)


def test_runs_are_broadcast_in_parts_under_the_limit(spark, docs, monkeypatch):
    want = sorted(map(tuple, line_dedup.removals(docs).collect()))
    near, seen = line_dedup._near, []

    def watched(rows, small, on, how):
        if on == "key":
            seen.append(small.count())
        return near(rows, small, on, how)

    monkeypatch.setattr(line_dedup, "_near", watched)
    line_dedup.removals(docs).collect()
    most = max(1, seen.pop() // 3)
    monkeypatch.setattr(line_dedup, "BROADCAST_ROWS", most)
    assert sorted(map(tuple, line_dedup.removals(docs).collect())) == want
    assert len(seen) > 1 and max(seen) <= most
    assert line_dedup._passes(10**9) == line_dedup.MOST_PASSES
    # a row of a broadcast takes 140 bytes or less; half of a driver's heap of 750 MB has to do, with as much again while it is built
    assert line_dedup.BROADCAST_ROWS * 140 * 2 < 375e6
