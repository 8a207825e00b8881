"""Each operator against brute force on a small hand-made table with nulls, empty, short, repeated and odd texts."""

from __future__ import annotations

import base64
import hashlib
import math
import random
import re
import zlib
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from rankweave.llm import components, dart_minhash, decontaminate, extendible_shards, factor_machine, genetic_packing, robust_outliers, suffix_dedup, token_attribution, tokens, toxic_segments, warc_store
from rankweave.llm.textkernel import BASE, Block, prefix_hash, slice_hash

WORDS = [f"{a}{b}{c}" for a in ("ba", "de", "gi", "lo", "mu") for b in ("", "n", "st") for c in ("a", "é", "ro", "x'")]


def prose(rng, n):
    return " ".join(rng.choice(WORDS) + rng.choice(["", "", "", ",", ".", "\n"]) for _ in range(n))


@pytest.fixture(scope="module")
def texts():
    rng = random.Random(4)
    base = prose(rng, 120)
    passage = prose(rng, 60)
    out = [prose(rng, rng.randrange(5, 200)) for _ in range(40)]
    out += [base, base, base.replace("ba ", "BA ", 2), base + " extra words at its end", prose(rng, 30) + passage + prose(rng, 30), passage + prose(rng, 10)]
    out += ["", None, " ", "one", "Two words", "x" * 500, "ab" * 300, "x\ny\nx\nx\n", "1 2 3 4 5 6 7 8 9 10 11 12", "ünï — 日本語 text with spaces\n\n\nend  ", "<|endoftext|> It's odd,isn't it?", "A#B $5 %% && || <tag>", base]
    return out


@pytest.fixture(scope="module")
def docs(spark, texts):
    rows = [(i, t, "en" if i % 3 else None, f"s{i % 2}", len(t or "")) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").repartition(3).persist()


@pytest.fixture(scope="module")
def empty(docs):
    return docs.limit(0)


def odd(docs):
    """Further columns with names that operators use themselves, a null id, and a repeated row."""
    wide = docs.select("*", *[F.lit(1).alias(c) for c in ("key", "n", "words", "row", "block", "score", "whole", "spans", "same", "parts")])
    return wide.unionByName(wide.filter("doc_id = 3")).unionByName(wide.filter("doc_id in (5, 6)").withColumn("doc_id", F.lit(None).cast("long")))


def test_hash_is_of_content():
    buf = np.frombuffer(b"abcabcab", np.uint8)
    p = prefix_hash(buf)
    assert slice_hash(p, np.array([0]), 3) == slice_hash(p, np.array([3]), 3) != slice_hash(p, np.array([1]), 3)
    assert BASE * pow(BASE, -1, 1 << 64) % (1 << 64) == 1


# ---- 1 ---------------------------------------------------------------------------------------------------------------


def test_decontamination(spark, docs, texts):
    find = lambda t: re.findall(decontaminate.WORD, re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    items = [(1, " ".join((texts[4] or "").split()[3:20])), (2, texts[44]), (3, "Two words"), (10, "one"), (5, None), (6, "!!"), (7, texts[1]), (7, texts[2])]
    benchmark = spark.createDataFrame(items, "item_id long, text string")
    grams = defaultdict(set)
    for i, t in items:
        w = find(t)
        for k in range(max(len(w) - 9, 1) if w else 0):
            grams[tuple(w[k : k + 10])].add(str(i))
    expected = {}
    for d, t in enumerate(texts):
        w, hit, held = find(t), set(), set()
        for n in {len(g) for g in grams}:
            for k in range(len(w) - n + 1):
                if (g := tuple(w[k : k + n])) in grams:
                    hit.update(range(k, k + n))
                    held |= grams[g]
        expected[d] = (len(w), len(hit), len(held), hashlib.sha256(",".join(sorted(held)).encode()).hexdigest(), bool(hit))
    for bound in (decontaminate.BROADCAST_BYTES, 0):  # joined by broadcast, and by shuffle
        got = {r[0]: tuple(r[1:]) for r in decontaminate.find_contamination(docs, benchmark, broadcast_bytes=bound).collect()}
        assert got == expected
    assert decontaminate.find_contamination(docs, benchmark.limit(0)).filter("contaminated").count() == 0
    assert decontaminate.find_contamination(docs.limit(0), benchmark).count() == 0
    repeated = sorted(map(tuple, decontaminate.find_contamination(odd(docs), benchmark).collect()), key=str)
    assert repeated == sorted([(d, *x) for d, x in expected.items()] + [(3, *expected[3]), (None, *expected[5]), (None, *expected[6])], key=str)
    clean = decontaminate.clean_documents(odd(docs), benchmark)
    assert clean.columns == odd(docs).columns
    assert {r.doc_id for r in clean.collect() if r.doc_id is not None} == {d for d, x in expected.items() if not x[-1]}


# ---- 2 ---------------------------------------------------------------------------------------------------------------


def _repeats(texts, length):
    seen, out = set(), []
    for t in texts:
        b = (t or "").encode()
        gone = np.zeros(len(b), bool)
        for k in range(len(b) - length + 1):
            s = b[k : k + length]
            if s in seen:
                gone[k : k + length] = True
            seen.add(s)
        edge = np.diff(np.concatenate([[0], gone.astype(int)]))
        out.append((len(b), int(gone.sum()), int((edge == 1).sum()), hashlib.sha256(bytes(np.frombuffer(b, np.uint8)[~gone])).hexdigest()))
    return out


def test_suffix_dedup(docs, texts, empty):
    got = {r[0]: tuple(r[1:]) for r in suffix_dedup.remove_repeats(docs).collect()}
    assert [got[i] for i in range(len(texts))] == _repeats(texts, 100)
    assert suffix_dedup.remove_repeats(empty).count() == 0
    wide = suffix_dedup.remove_repeats(odd(docs), keep=odd(docs).columns)
    assert wide.columns == odd(docs).columns and wide.count() == odd(docs).count()
    rows = [r for r in wide.collect() if r.doc_id == 3]
    assert sorted(len(r.text) for r in rows)[0] < len(texts[3])  # of two equal rows the later is cut


def test_suffix_dedup_of_a_common_string(spark, monkeypatch):
    """A string of 60 bytes amid different text in every document, and one of 150 bytes in half of them: groups are split."""
    rng = random.Random(12)
    common, passage = "".join(rng.choice("abcdefgh ") for _ in range(60)), "".join(rng.choice("ijklmnop ") for _ in range(150))
    noise = lambda n: "".join(rng.choice("qrstuvwxyz ") for _ in range(n))
    rows = [(i, noise(rng.randrange(40, 90)) + common + noise(90) + (passage if i % 2 else "") + noise(20)) for i in range(60)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    plain = sorted(map(tuple, suffix_dedup.remove_repeats(docs).collect()))
    monkeypatch.setattr(suffix_dedup, "HOT_BYTES", 1)
    monkeypatch.setattr(suffix_dedup, "DEEPER", 3)
    assert sorted(map(tuple, suffix_dedup.remove_repeats(docs).collect())) == plain == [(i, *x) for i, x in enumerate(_repeats([t for _, t in rows], 100))]
    data = np.frombuffer(rows[0][1].encode(), np.uint8)
    group, first, more, place = suffix_dedup.deeper_segments(data, 0, 60, 100)
    assert first[0] == 0 and (np.diff(first, append=61) == more + 1).all() and len(group) == len(first) == len(place)


def test_suffix_dedup_survives_hash_collisions(docs, texts, monkeypatch):
    """With hashes of two bits nearly everything collides, and verification has to decide."""
    buf = np.frombuffer("".join(t or "" for t in texts).encode(), np.uint8)
    place = np.arange(0, 3000, 7)
    group, doc = np.zeros(len(place), np.int64), place // 500
    good = suffix_dedup.repeated_windows(buf, prefix_hash(buf), place, group, doc, place)
    monkeypatch.setattr(suffix_dedup, "slice_hash", lambda p, s, n: slice_hash(p, s, n) & np.uint64(3))
    assert (suffix_dedup.repeated_windows(buf, prefix_hash(buf), place, group, doc, place) == good).all()


# ---- 3 ---------------------------------------------------------------------------------------------------------------


def test_statistics_and_rules(docs, texts, empty):
    got = {r.doc_id: r for r in robust_outliers.judge(docs).collect()}
    for i, t in enumerate(texts):
        t = t or ""
        w = re.findall("[^\x20\x09-\x0d]+", t)
        lines, seen, dup = t.split("\n"), set(), 0
        for x in lines:
            if re.search("[^\x20\x09-\x0d]", x):
                dup += x in seen
                seen.add(x)
        c = Counter(tuple(w[k : k + 5]) for k in range(len(w) - 4))
        held = {j for k in range(len(w) - 4) if c[tuple(w[k : k + 5])] > 1 for j in range(k, k + 5)}
        r = got[i]
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == (len(w), sum(map(len, w)), len(re.findall("[#*$%&|<>]", t)), dup, len(held)), i
        assert r.base_failed == (len(w) < 10 or 100 * len(held) > 20 * len(w)) and (not r.base_failed or not r.kept)
    assert robust_outliers.judge(empty).count() == 0
    assert robust_outliers.judge(odd(docs)).count() == odd(docs).count()


def test_outliers_are_found(spark):
    rng = random.Random(2)
    unlike = " ".join(f"{w} ###$$$%%%" for w in prose(rng, 80).split())
    rows = [(i, prose(rng, rng.randrange(60, 160)), "en", "s", 0) for i in range(400)] + [(900 + i, unlike + f" z{i}", "en", "s", 0) for i in range(5)]
    got = {r.doc_id: r.kept for r in robust_outliers.judge(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")).collect()}
    assert not any(got[900 + i] for i in range(5)) and sum(got[i] for i in range(400)) > 390


def test_chi_square():
    assert robust_outliers.chi2_quantile(0.999, 5) == pytest.approx(20.515, abs=1e-3)
    assert robust_outliers.chi2_below(14.067, 7) == pytest.approx(0.95, abs=1e-4)


def test_least_determinant_against_brute_force(spark, tmp_path):
    """Three scopes with a fifth of the rows elsewhere; brute force concentrates on exact shares from 200 random starts."""
    rng = np.random.default_rng(7)
    unit, rows = robust_outliers.UNIT, []
    for lang, source, n in (("a", "s", 150), ("a", "t", 120), ("b", None, 90)):
        x = rng.normal(size=(n, 5)) @ rng.normal(size=(5, 5)) * 0.3
        x[: n // 5] += 6
        rows += [(len(rows) + i, lang, source, *(int(v) for v in np.round(r * unit))) for i, r in enumerate(x)]
    names = [f"x{i}" for i in range(5)]
    table = spark.createDataFrame(rows, "row long, lang string, source string, " + ", ".join(f"{c} long" for c in names))
    got = {r.scope: r for r in robust_outliers.concentrated(robust_outliers.scoped(table), f"file://{tmp_path}").collect()}
    assert sorted(r.level for r in got.values()) == [0, 0, 0, 1, 1, 2]
    for name, own in (('{"l":"=a","s":"=s"}', lambda r: r[2] == "s"), ('{"l":"=b","s":"null"}', lambda r: r[1] == "b"), ('{"l":"=a"}', lambda r: r[1] == "a")):
        x = np.array([r[3:] for r in rows if own(r)], float)
        h, best = math.ceil(robust_outliers.H_SHARE * len(x)), (np.inf, None)
        for _ in range(200):
            near, last = rng.choice(len(x), 8, replace=False), None
            while True:
                mean, whole = x[near].mean(axis=0), robust_outliers.regularised(np.cov(x[near].T, bias=True))
                logdet = np.linalg.slogdet(whole)[1]
                if last is not None and last - logdet < 1e-9:
                    break
                last = logdet
                near = np.argsort(np.einsum("ij,jk,ik->i", x - mean, np.linalg.inv(whole), x - mean))[:h]
            best = min(best, (logdet, mean.tolist()))
        assert got[name].logdet == pytest.approx(best[0], abs=0.05)
        assert np.abs([got[name][f"m{i}"] - best[1][i] for i in range(5)]).max() < 0.1 * unit


def test_small_scopes_lean_on_wider_ones(spark):
    """One text of a source of its own, like the rest and unlike it; in a corpus of a few texts nothing is far away."""
    rng = random.Random(3)
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    rows = [(i, prose(rng, rng.randrange(60, 160)), "en", "s", 0) for i in range(400)]
    rows += [(900, prose(rng, 100), "en", "own", 0), (901, " ".join(f"{w} ###$$$%%%" for w in prose(rng, 80).split()), "en", None, 0)]
    got = {r.doc_id: r.kept for r in robust_outliers.judge(spark.createDataFrame(rows, schema)).collect()}
    assert got[900] and not got[901]
    assert robust_outliers.judge(spark.createDataFrame(rows[:3], schema)).filter("kept").count() == 3


# ---- 4 ---------------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("limit", [1, 300, 2000, 1 << 30])
def test_shards(docs, texts, empty, limit):
    got = extendible_shards.assign_shards(docs, limit).toPandas()
    con = duckdb.connect()
    con.register("documents", docs.toPandas())
    want = con.execute(extendible_shards.shards_sql(limit)).df()
    order = sorted(got.columns)
    assert got[order].sort_values("doc_id").reset_index(drop=True).astype(str).equals(want[order].sort_values("doc_id").reset_index(drop=True).astype(str))
    sums = got.groupby("shard_id").n_bytes.sum()
    assert all(sums[s] <= limit or len(g) == 1 for s, g in got.groupby("shard_id"))
    assert extendible_shards.assign_shards(empty, limit).count() == 0


# ---- 5, 6 ------------------------------------------------------------------------------------------------------------


def test_token_attribution(docs, texts, empty):
    from rankweave import _tokenizer_assets as P
    import tiktoken

    with open(P.path("byte_bpe_50k.tiktoken"), "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    encoding = tiktoken.Encoding("t", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    results = {rule: defaultdict(list) for rule in token_attribution.RULES}
    for rule, held in results.items():
        for r in token_attribution.count_tokens(docs, rule=rule).orderBy("doc_id", "section").collect():
            held[r.doc_id].append(r)
    for i, t in enumerate(texts):
        t = t or ""
        parts = re.findall("[^\n]*\n|[^\n]+", t) or [""]
        ends = np.cumsum([len(p.encode()) for p in parts])
        counts, at = {rule: [0] * len(parts) for rule in results}, 0
        for token in encoding.encode_ordinary(t):
            n = len(encoding.decode_single_token_bytes(token))
            inside = [int(np.searchsorted(ends, b, side="right")) for b in range(at, at + n)]
            at += n
            counts["first"][inside[0]] += 1
            counts["last"][inside[-1]] += 1
            counts["largest"][max(sorted(set(inside)), key=inside.count)] += 1
        for rule, held in results.items():
            assert [r.n_tokens for r in held[i]] == counts[rule], (i, rule)
            assert [r.end_char for r in held[i]] == np.cumsum([len(p) for p in parts]).tolist()
    fields = token_attribution.count_tokens(docs, fields=["source", "text"]).filter("doc_id = 2").orderBy("section").collect()
    assert len(fields) == 2 and fields[0].end_char == 3 and fields[1].end_char == 3 + len(texts[2])
    assert token_attribution.count_tokens(empty).count() == 0


def test_packing(docs, texts, empty):
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(genetic_packing.default_tokenizer())
    got = genetic_packing.pack(genetic_packing.token_pieces(docs, genetic_packing.default_tokenizer(), 256), 256, 20).collect()
    expected = {}
    for i, t in enumerate(texts):
        ids = [*tokenizer.encode(t or "", add_special_tokens=False).ids, 1]
        for piece, at in enumerate(range(0, len(ids), 256)):
            part = np.array(ids[at : at + 256], "<u4")
            expected[i, piece] = (at, len(part), zlib.crc32(part.tobytes()))
    assert {(r.doc_id, r.piece): (r.start, r.length, r.ids_crc32) for r in got} == expected and len(got) == len(expected)
    by = defaultdict(list)
    for r in got:
        by[r.sequence_id].append((r.offset, r.length))
    for held in by.values():
        at = 0
        for offset, length in sorted(held):
            assert offset == at
            at += length
        assert at <= 256
    assert len(by) <= 1.1 * math.ceil(sum(x[1] for x in expected.values()) / 256) + 1
    assert genetic_packing.pack_documents(empty).count() == 0
    assert genetic_packing.pack_documents(odd(docs)).filter("piece = 0").count() == odd(docs).count()


def test_ids_of_odd_texts():
    """Pieces of a block give the ids of whole texts: marks that compose with a small letter only, Latin letters by punctuation."""
    from tokenizers import Tokenizer

    path, rng = genetic_packing.default_tokenizer(), random.Random(11)
    tokenizer, cache = Tokenizer.from_file(path), tokens.word_cache(path)
    usual = [*"abcJHTWYKIZz.'<>=|#019_ \n", "'s", "'ll", "ing", "THE"]
    rare = [*"éÉÈßÿÝÜ×÷ªºµñÇ\u0300\u0308\u030a\u030c\u0331\u0323\u0338\u0307\u1dc2\u05b0\x85\xa0\u2028\u0130\u03a3\u212a\x1c\0日"]
    texts = ["J\u030c", "W\u030aing", "ÉCOLE.", "<\u0338é.é\u0301,", "", *("".join(rng.choice(rng.choice((usual, usual, rare))) for _ in range(rng.randrange(30))) for _ in range(2000))]
    for some in (texts[i : i + 50] for i in range(0, len(texts), 50)):
        flat, counts = tokens.word_ids(Block([t.encode() for t in some]), cache)
        assert [p.tolist() for p in np.split(flat, np.cumsum(counts)[:-1])] == [tokenizer.encode(t, add_special_tokens=False).ids for t in some]
    cache.clear()


def test_plain_words_are_encoded_together(monkeypatch):
    """The tokenizer gets few texts for many distinct words, and the ids stay those of each word."""
    import tokenizers

    path, sent = genetic_packing.default_tokenizer(), []
    whole = tokenizers.Tokenizer.from_file(path)

    class Counting:
        model, get_vocab = whole.model, whole.get_vocab

        @staticmethod
        def encode_batch_fast(given, **how):
            sent.extend(given)
            return whole.encode_batch_fast(given, **how)

    monkeypatch.setattr(tokenizers, "Tokenizer", type("Loader", (), {"from_file": staticmethod(lambda path: Counting)}))
    monkeypatch.setattr(tokens, "_CACHES", {})
    words = [f"{a}{b}{c}{d}" for a in WORDS[:12] for b in WORDS[:12] for c in WORDS[:12] for d in ("", ".", "42")]
    flat, counts = tokens.word_ids(Block([w.encode() for w in words]), tokens.word_cache(path))
    assert [p.tolist() for p in np.split(flat, np.cumsum(counts)[:-1])] == [e.ids for e in whole.encode_batch_fast(words, add_special_tokens=False)]
    odd_ones = {w for w in words if "'" in w or w.endswith("42")}
    assert len(sent) <= len(odd_ones) + 1 + math.ceil(len(words) / tokens.JOINED)


def test_crossover_keeps_every_item():
    rng = np.random.default_rng(3)
    lengths = rng.integers(1, 100, 300)
    a, b = (genetic_packing.seeded(lengths, 100, rng, x) for x in (0.0, 0.4))
    child = genetic_packing.crossed(a, b, lengths, 100, rng)
    assert (np.bincount(child.bin_of, weights=lengths) == child.fill).all() and child.fill.max() <= 100 and len(child.bin_of) == 300
    best = genetic_packing.evolved(lengths, [a, b], 100, rng, 30)[0]
    assert best.score <= min(a.score, b.score)


# ---- 7 ---------------------------------------------------------------------------------------------------------------


def _bags(texts):
    find = re.compile(r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+")
    out = []
    for t in texts:
        w = find.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        out.append(Counter(tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))) if w else Counter())
    return out


def _linked(bags, threshold=0.8):
    """Pairs at or above the threshold, by what they share of each shingle."""
    postings, sizes = defaultdict(list), [sum(b.values()) for b in bags]
    for i, bag in enumerate(bags):
        common = Counter()
        for shingle, times in bag.items():
            for j, other in postings[shingle]:
                common[j] += min(times, other)
            postings[shingle].append((i, times))
        for j, n in common.items():
            if n >= threshold * (sizes[i] + sizes[j] - n) - 1e-9:
                yield j, i


def _classes(ids, texts):
    """Brute force: the least id of each component of weighted similarities of at least 0.8."""
    parent = list(range(len(ids)))

    def root(x):
        while parent[x] != x:
            parent[x] = x = parent[parent[x]]
        return x

    for a, b in _linked(_bags(texts)):
        x, y = sorted((root(a), root(b)), key=lambda i: ids[i])
        parent[y] = x
    return {k: ids[root(i)] for i, k in enumerate(ids)}


def _edited(rng, base, n, edits, tag):
    for i in range(n):
        w = list(base)
        for k in rng.sample(range(len(w)), edits):
            w[k] = f"edit{tag}{i}x{k}"
        yield " ".join(w)


def test_near_duplicates(docs, texts, empty):
    got = {r.doc_id: r.class_id for r in dart_minhash.classes(docs).collect()}
    assert got == _classes(list(range(len(texts))), texts)
    assert dart_minhash.classes(empty).count() == 0
    kept = dart_minhash.one_of_each_class(odd(docs))
    assert kept.columns == odd(docs).columns and kept.filter("doc_id = 3").count() <= 1


def test_near_duplicates_of_the_whole_table(spark):
    table = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = table.select("doc_id", "text").collect()
    got = {r.doc_id: r.class_id for r in dart_minhash.classes(table).collect()}
    assert got == _classes([r.doc_id for r in rows], [r.text for r in rows])


def test_weights_count(spark):
    """Equal sets of shingles, but one line three times in one of them: 0.6 by weight."""
    rng = random.Random(5)
    line, rest = prose(rng, 100), prose(rng, 104)
    rows = [(1, f"{line} {rest}"), (2, " ".join([line] * 3 + [rest])), (3, f"{line} {rest} x")]
    got = {r.doc_id: r.class_id for r in dart_minhash.classes(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {1: 1, 2: 2, 3: 1} == _classes([1, 2, 3], [t for _, t in rows])


@pytest.mark.parametrize("small,width", [(4, 1), (32, 4)])
def test_large_buckets_lose_no_link(spark, monkeypatch, small, width):
    """Groups larger than the buckets that are paired in full: near copies, and texts that share a template without being links."""
    monkeypatch.setattr(dart_minhash, "SMALL", small)
    monkeypatch.setattr(dart_minhash, "BLOCK", 8)
    monkeypatch.setattr(dart_minhash, "WIDTH", width)
    rng = random.Random(8)
    base, template = prose(rng, 200).split(), prose(rng, 200).split()
    texts = [*_edited(rng, base, 60, 4, "a"), *_edited(rng, template, 60, 7, "b"), *(prose(rng, 150) for _ in range(20))]
    ids = [3 * i for i in range(len(texts))]
    rng.shuffle(ids)
    got = {r.doc_id: r.class_id for r in dart_minhash.classes(spark.createDataFrame(list(zip(ids, texts, strict=True)), "doc_id long, text string")).collect()}
    assert got == _classes(ids, texts)


@pytest.mark.parametrize("edits", [1, 3])
def test_pairs_of_a_large_group_stay_near_its_size(spark, tmp_path, edits):
    """Copies with few edits, and copies that are near to the original only (three edits: 0.86 to it, 0.74 to each other)."""
    rng = random.Random(9)
    base = prose(rng, 200).split()
    rows = list(enumerate([*_edited(rng, base, 1199, edits, "c"), " ".join(base)]))
    docs = spark.createDataFrame(rows, "key long, text string")
    found = dart_minhash.near_duplicate_classes(docs, f"file://{tmp_path}")
    assert found.select("class_id").distinct().count() == 1
    pairs = sum(spark.read.parquet(f"file://{p}").count() for p in tmp_path.glob("*_pairs"))
    assert 1199 <= pairs < 3 * 1200


def test_pairs_of_a_large_group_without_links_stay_in_tasks(spark, tmp_path, monkeypatch):
    """300 texts of one template, 0.7 to 0.76 alike: signatures alone take thousands of their pairs for possible links."""
    monkeypatch.setattr(dart_minhash, "SMALL", 8)
    rng = random.Random(11)
    rows = list(enumerate(_edited(rng, prose(rng, 400).split(), 300, 6, "t")))
    docs = spark.createDataFrame(rows, "key long, text string")
    found = {r.key: r.class_id for r in dart_minhash.near_duplicate_classes(docs, f"file://{tmp_path}").collect()}
    assert found == _classes([k for k, _ in rows], [t for _, t in rows])
    late = [spark.read.parquet(f"file://{p}").count() for p in tmp_path.glob("late_*_pairs")]
    assert late and sum(late) < 300


def test_few_edges_are_contracted_on_the_driver(spark, tmp_path, monkeypatch):
    """A long chain in mixed order, a star, a loop, repeats and no edge: the same components either way, and no table is written for few."""
    rng = random.Random(12)
    chain = rng.sample(range(1000, 1200), 60)
    rows = [*zip(chain, chain[1:]), *((7, 20 + i) for i in range(9)), (5, 5), (3, 9), (9, 3), (3, 9)]
    edges = spark.createDataFrame(rows, "a long, b long")
    found = []
    for few in (components.FEW, 1):
        monkeypatch.setattr(components, "FEW", few)
        found.append(sorted(tuple(r) for r in components.components(edges, f"file://{tmp_path}", "x").collect()))
        assert few == 1 or not list(tmp_path.glob("x_*"))
        assert components.components(edges.limit(0), f"file://{tmp_path}", f"none_{few}").isEmpty()
    assert found[0] == found[1] and (max(chain), min(chain)) in found[0] and (9, 3) in found[0]


def test_tallies_bound_the_exact_similarity():
    """Sets of any size and weight, nested ones, and weights beyond what a place holds: the bound is never below the similarity."""
    rng = np.random.default_rng(3)
    universe = rng.integers(0, 1 << 63, 3000).astype(np.uint64)
    sets = [(universe[rng.permutation(3000)[: int(n)]], rng.integers(1, top + 1, int(n)).astype(float)) for n in (1, 40, 64, 65, 120, 700, 1500, 2900) for top in (1, 3, 400)]
    sets += [(universe[:n], np.ones(n)) for n in (900, 1000, 1100, 1200)]
    packed = dart_minhash.tallied(np.concatenate([e for e, _ in sets]), np.concatenate([w for _, w in sets]), np.array([len(e) for e, _ in sets]))
    tally = dart_minhash.Tallies(packed)
    for i, x in enumerate(sets):
        bound = tally.at_most(i, np.arange(len(sets)))
        exact = [dart_minhash.weighted_jaccard(*x, *y) for y in sets]
        assert (bound >= np.array(exact) - 1e-12).all() and bound[i] == pytest.approx(1)


def test_pairs_of_one_small_bucket_are_candidates(spark):
    """Two rows that meet once, neither in a large bucket, beside two that meet twice, and two already in one component."""
    rows = spark.createDataFrame([(1, 10, 2, 10), (1, 11, 2, 11), (2, 20, 2, 20), (2, 21, 2, 21), (3, 20, 2, 20), (3, 21, 2, 21), (4, 30, 3, 30), (4, 31, 3, 30), (4, 32, 3, 32)], "bucket long, key long, count long, root long")
    assert sorted(tuple(r) for r in dart_minhash.small_pairs(rows).collect()) == [(10, 11), (20, 21), (30, 32), (31, 32)]


def test_signatures_estimate_weighted_similarity():
    rng = np.random.default_rng(1)
    element = rng.integers(0, 1 << 62, 60).astype(np.uint64)
    x, y = rng.uniform(0.1, 5, 60), rng.uniform(0.1, 5, 60)
    s = dart_minhash.signatures(np.concatenate([element, element]), np.array([60, 60]), np.concatenate([x, y]), 4096)
    assert (s[0] == s[1]).mean() == pytest.approx(np.minimum(x, y).sum() / np.maximum(x, y).sum(), abs=0.04)


def test_darts_of_few_elements_are_drawn_together(monkeypatch):
    """A text of one shingle draws thousands of darts; its signature is the same whatever it shares a block with and however many are drawn at a time."""
    rng = np.random.default_rng(2)
    element = rng.integers(0, 1 << 62, 301).astype(np.uint64)
    counts, weight = np.array([1, 300]), np.append(3.0, rng.integers(1, 4, 300))
    calls = []
    plain = dart_minhash.mixed
    monkeypatch.setattr(dart_minhash, "mixed", lambda x: calls.append(1) or plain(x))
    together = dart_minhash.signatures(element, counts, weight)
    assert len(calls) < 400
    assert (dart_minhash.signatures(element[:1], counts[:1], weight[:1]) == together[:1]).all()
    monkeypatch.setattr(dart_minhash, "TURN_DARTS", 1)
    assert (dart_minhash.signatures(element, counts, weight) == together).all()


# ---- 8, 9 ------------------------------------------------------------------------------------------------------------


def test_maximal_segments():
    scores = [4, -5, 3, -3, 1, 2, -2, 2, -2, 1, 5]
    assert toxic_segments.maximal_segments(scores) == [(0, 1, 4), (2, 3, 3), (4, 11, 7)]
    rng = random.Random(5)
    for _ in range(50):
        s = [rng.uniform(-2, 1) for _ in range(40)]
        best = max((sum(s[a:b]), a, b) for a in range(40) for b in range(a + 1, 41))[0]
        found = toxic_segments.maximal_segments(s)
        assert max([x[2] for x in found], default=0) == pytest.approx(max(best, 0) if found else 0)
        assert all(a[1] <= b[0] for a, b in zip(found, found[1:], strict=False))


@pytest.fixture(scope="module")
def labelled(spark):
    rng = random.Random(6)
    rows, labels = [], []
    for i in range(900):
        toxic, poor = i % 5 == 0, i % 4 == 0
        w = prose(rng, rng.randrange(20, 120)).split(" ")
        if toxic:
            for k in rng.sample(range(len(w)), 3):
                w[k] = rng.choice(["vilest", "scumbag", "filthy"])
        if poor:
            w = [x + "$$%%" for x in w]
        rows.append((i, " ".join(w)))
        labels.append((i, int(not poor), int(toxic)))
    rows += [(2000, ""), (2001, None), (None, "a text without an id")]
    return spark.createDataFrame(rows, "doc_id long, text string").persist(), spark.createDataFrame(labels, "doc_id long, quality int, toxic int").persist()


@pytest.mark.parametrize("method, label, parts, held, sign", [(factor_machine, "quality", 5, 0, 1), (toxic_segments, "toxic", 3, 1, 1)])
def test_classifiers(labelled, method, label, parts, held, sign):
    docs, labels = labelled
    got = method.classify(docs, labels).collect()
    assert len(got) == 903 and all(0 <= r.score <= 1 and r.predicted == int(r.score >= method.THRESHOLD) for r in got)
    truth = {r.doc_id: r[label] for r in labels.collect()}
    judged = [r for r in got if r.doc_id in truth and r.held_out]
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % parts == held) for r in got if r.doc_id is not None)
    assert sum(r.predicted == truth[r.doc_id] for r in judged) / len(judged) > 0.95
    assert method.classify(docs, labels.limit(0)).filter("score <> 0.5").count() == 0
    assert method.classify(docs.limit(0), labels).count() == 0


@pytest.mark.parametrize("sf, found, wrong", [("sf0.01", 13, 2), ("sf0.1", 115, 10)])
def test_toxic_documents_of_the_held_out_fold(spark, sf, found, wrong):
    """Floors: 13 of 18 and 115 of 144 (some labelled documents hold nothing that marks them)."""
    docs, labels = (spark.read.parquet(f"/root/testdata/{sf}/{t}.parquet") for t in ("documents", "labels"))
    judged = toxic_segments.classify(docs, labels).filter("held_out AND predicted = 1").join(labels, "doc_id")
    assert judged.filter("toxic = 1").count() >= found and judged.filter("toxic = 0").count() <= wrong


def test_passages(labelled):
    docs, labels = labelled
    found = toxic_segments.passages(docs, toxic_segments.train(docs, labels)).collect()
    assert found and all(re.search("vilest|scumbag|filthy", r.passage) for r in found)


def test_interactions_in_linear_time():
    rng = np.random.default_rng(2)
    state = dict(bias=np.zeros(1), dense_w=np.zeros(14), dense_v=np.zeros((14, 6)), word_w=np.zeros(factor_machine.BUCKETS), word_v=rng.normal(size=(factor_machine.BUCKETS, 6)), mean=np.zeros(14), scale=np.ones(14))
    bucket = rng.integers(0, factor_machine.BUCKETS, 7)
    v = state["word_v"][bucket] * factor_machine.WORD_MASS / 7
    pairs = sum(v[i] @ v[j] for i in range(7) for j in range(i))
    assert factor_machine.Model(state).raw(np.zeros((1, 14)), bucket, np.array([7]))[0] == pytest.approx(pairs, rel=1e-4)


def test_a_repeated_word_does_not_meet_itself():
    rng = np.random.default_rng(3)
    state = dict(bias=np.zeros(1), dense_w=np.zeros(14), dense_v=np.zeros((14, 6)), word_w=rng.normal(size=factor_machine.BUCKETS), word_v=rng.normal(size=(factor_machine.BUCKETS, 6)), mean=np.zeros(14), scale=np.ones(14))
    texts = [[5] * 9, [1, 2, 1, 3, 2, 1], [], [7]]
    want = []
    for t in texts:
        x = {b: n * factor_machine.WORD_MASS / len(t) for b, n in Counter(t).items()}
        want.append(sum(state["word_w"][b] * x[b] for b in x) + sum(state["word_v"][a] @ state["word_v"][b] * x[a] * x[b] for a in x for b in x if a < b))
    got = factor_machine.Model(state).raw(np.zeros((4, 14)), np.array([b for t in texts for b in t], np.int64), np.array([len(t) for t in texts]))
    assert list(got) == pytest.approx(want, rel=1e-4, abs=1e-4)


# ---- 10 --------------------------------------------------------------------------------------------------------------


def test_warc_round_trip(spark, tmp_path):
    rows = [(1, "http://a/1", "<p>é</p>"), (2, "http://a/2", "<p>é</p>"), (3, None, None), (4, "http://a/ 4\n", ""), (5, "u", "x" * 100_000), (None, "n", "<p>é</p>"), (2, "http://a/2", "<p>é</p>"), (7, "r", "a\r\n\r\nb")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("winner", F.lit(0))
    got = sorted((tuple(r) for r in warc_store.round_trip(pages).collect()), key=str)
    digest = lambda h: base64.b32encode(hashlib.sha1((h or "").encode()).digest()).decode()
    want = [(p, len((h or "").encode()), digest(h), "revisit" if (p, h) == (1, "<p>é</p>") or p == 3 else "response", 2 if p == 1 else 4 if p == 3 else None) for p, _, h in rows]
    assert got == sorted(want, key=str)
    assert warc_store.round_trip(pages.limit(0)).count() == 0


def test_ranges_are_coalesced():
    spans = [(0, 10), (10, 5), (100, 5), (106, 4), (5000, 1)]
    assert list(warc_store.coalesced(spans, 8, 1000)) == [(0, 15, [0, 1]), (100, 10, [2, 3]), (5000, 1, [4])]
    assert [x[2] for x in warc_store.coalesced(spans, 10_000, 12)] == [[0], [1], [2, 3], [4]]


def test_clashing_names_repeats_and_a_very_long_text(spark, docs):
    """Columns named like the operators' own, repeated rows, null ids, and a text of 120,000 words beside the others."""
    rng = random.Random(15)
    long = " ".join(rng.choice(WORDS).replace("'", "") + str(i % 977) for i in range(120_000))
    wide = odd(docs)
    wide = wide.unionByName(wide.limit(1).withColumn("doc_id", F.lit(5000).cast("long")).withColumn("text", F.lit(long)))
    n = wide.count()
    benchmark = spark.createDataFrame([(1, " ".join(long.split()[70_000:70_012]))], "item_id long, text string")
    labels = spark.createDataFrame([(i, i % 2, i % 2, 0) for i in range(40)], "doc_id long, quality int, toxic int, key int")
    one = lambda df: [r for r in df.collect() if r.doc_id == 5000]
    (hit,) = one(decontaminate.find_contamination(wide, benchmark))
    assert hit.n_words == 120_000 and hit.n_hit == 12
    (cut,) = one(suffix_dedup.remove_repeats(wide))
    assert cut.n_bytes == len(long.encode())
    (judged,) = one(robust_outliers.judge(wide))
    assert judged.n_words == 120_000
    assert one(dart_minhash.classes(wide))[0].class_id is not None
    (shard,) = one(extendible_shards.assign_shards(wide))
    assert shard.n_bytes == len(long.encode())
    pieces = one(genetic_packing.pack_documents(wide))
    assert len(pieces) > 10 and sorted(r.start for r in pieces) == [4096 * i for i in range(len(pieces))]
    assert sum(r.n_tokens for r in one(token_attribution.count_tokens(wide))) > 120_000
    for method in (factor_machine, toxic_segments):
        scored = method.classify(wide, labels)
        assert scored.count() == n and len(one(scored)) == 1
    for df in (decontaminate.find_contamination(wide, benchmark), suffix_dedup.remove_repeats(wide), robust_outliers.judge(wide), extendible_shards.assign_shards(wide)):
        assert df.count() == n


def test_pipeline(spark, sf_dir, docs, texts):
    """Every stage, on its own input, against brute force: copies, repeated strings, benchmark passages, and what must be left alone."""
    import corpus_pipeline

    stage = dict(corpus_pipeline.STAGES)
    benchmark = spark.read.parquet(f"{sf_dir}/benchmark.parquet").filter("text IS NOT NULL").orderBy("item_id").first().text
    held = [*texts, f"{prose(random.Random(1), 30)} {benchmark} {prose(random.Random(2), 30)}"]
    raw = spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in enumerate(held)], "doc_id long, text string, lang string, source string, n_chars long")
    rows_of = lambda df: {r.doc_id: r for r in df.collect()}

    model = factor_machine.train(raw, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    good = {r.doc_id for r in factor_machine.score(raw, model).collect() if r.predicted == 1}
    first = stage["quality classifier"](spark, raw, sf_dir)
    kept = rows_of(first)
    assert first.columns == raw.columns and set(kept) == good and all(kept[i].text == held[i] for i in kept)

    second = rows_of(stage["near-duplicates"](spark, raw, sf_dir))
    assert set(second) == {i for i, c in _classes(list(range(len(held))), held).items() if i == c} and all(second[i].text == held[i] for i in second)

    third = rows_of(stage["suffix-array dedup"](spark, raw, sf_dir))
    assert set(third) == set(range(len(held)))
    for i, (n, removed, _, digest) in enumerate(_repeats(held, 100)):
        text = third[i].text
        assert third[i].n_chars == len(text) and (len(text.encode()) != n - removed or hashlib.sha256(text.encode()).hexdigest() == digest)
        assert removed or text == (held[i] or "")

    words = lambda t: re.findall(decontaminate.WORD, re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    grams = {tuple(w[k : k + 10]) for (t,) in spark.read.parquet(f"{sf_dir}/benchmark.parquet").select("text").collect() for w in [words(t)] for k in range(max(len(w) - 9, 1) if w else 0)}
    clean = {i for i, t in enumerate(held) if not any(tuple(words(t)[k : k + n]) in grams for n in {len(g) for g in grams} for k in range(len(words(t)) - n + 1))}
    fourth = rows_of(stage["decontamination"](spark, raw, sf_dir))
    assert set(fourth) == clean and len(held) - 1 not in clean and all(fourth[i].text == held[i] for i in clean)

    packed = stage["packing"](spark, raw, sf_dir).collect()
    assert {r.doc_id for r in packed if r.piece == 0} == set(range(len(held)))
    filled = defaultdict(int)
    for r in sorted(packed, key=lambda r: (r.sequence_id, r.offset)):
        assert r.offset == filled[r.sequence_id]
        filled[r.sequence_id] += r.length
    assert max(filled.values()) <= 4096


def test_pipeline_runs_through(spark, sf_dir):
    import corpus_pipeline

    before = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        after = stage(spark, before, sf_dir).persist()
        assert after.columns == before.columns and {r.doc_id for r in after.select("doc_id").collect()} <= {r.doc_id for r in before.select("doc_id").collect()}
        before = after
    assert corpus_pipeline.STAGES[-1][1](spark, before, sf_dir).filter("piece = 0").count() == before.count()
