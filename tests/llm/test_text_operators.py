"""The text operators against plain Python, exact round trips and held-out accuracy, on small awkward tables."""

import hashlib
import json
import math
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
from eccspark import _tokenizer_assets
import pytest
import xxhash
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from eccspark.llm import byte_bpe, common, exact_dedup, language_id, license_scan, packing, passages, pii, ppm, quality, simhash
from eccspark.llm.common import TO_LOWER
from eccspark.llm.components import connected_components

SCHEMA = "doc_id long, text string, lang string, source string, key string, part int, n bigint"
WORDS = "the of and to in a is that for it as was with be by on not he his but at are this have from or had an they which".split()
FREMD = "der die und in den von zu das mit sich des auf für ist im dem nicht ein eine als auch es an werden aus er hat dass".split()


def prose(rng, n, words=WORDS):
    return " ".join(rng.choice(words) + rng.choice(["", "ing", "en", "s", "ist"]) for _ in range(n))


def texts():
    rng = random.Random(3)
    base = [prose(rng, rng.randrange(60, 160), w) for w in (WORDS, FREMD) for _ in range(20)]
    shared = prose(rng, 70)
    out = [None, "", " \t\n", "One", "two Words", "ÀÉ ÏÖ ß Straße", "x" * 3000, "日本 語 テキスト 🙂", "a|b&c<d>", "<|endoftext|> x<|endoftext|>"]
    out += base + [base[0].upper(), base[0], base[0] + " more", base[5], base[5]]
    out += [prose(rng, 30) + " " + shared + " " + prose(rng, 20), shared.title() + " " + prose(rng, 90)]
    out += ["Mail a.b@c.org or +1 (555) 010-9999, 10.0.0.256 10.1.2.3, 4111 1111 1111 1111, 4111111111111112, 12 4111 1111 1111 1111 345678 a@b@c.de x@y", 'token = "' + "0af3" * 10 + '" 1.2.3.4.5.6.7.8 ++49 30 1234567 12-34-56-78-90-12-34-56-78-90-12']
    out += ["This is under the MIT License. mit-license? Licensed under the Apache License, Version 2.0.", "GNU General Public License, version 3 ... general\npublic license", "MIT license license apache  LICENSE", "CC BY-NC 4.0; SPDX-License-Identifier: BSL-1.0"]
    out += ["same line\n" * 30, " ".join(["again"] * 80), "### " * 40 + "word $ %"]
    return out


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, "de" if t and "die" in t.split() else "en", "s", "k", 1, 2) for i, t in enumerate(texts())]
    rows += [rows[12], (None, "no id at all", None, None, None, None, None), (None, None, None, None, None, None, None)]
    return spark.createDataFrame(rows, SCHEMA).repartition(5)


@pytest.fixture(scope="module")
def rows(docs):
    return [(r["doc_id"], r["text"]) for r in docs.collect()]


def by_id(df):
    return {r["doc_id"]: r for r in df.collect() if r["doc_id"] is not None}


def low(t):
    return (t or "").translate(TO_LOWER)


def split(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t)


def test_exact_dedup(docs, rows):
    groups = defaultdict(list)
    for i, t in rows:
        groups[low(t)].append(i)
    got = exact_dedup.exact_dedup(docs, capacity=4).collect()
    assert len(got) == len(rows)
    for r in got:
        assert re.fullmatch("[0-9a-f]{64}", r["text_sha256"])
    want = Counter()
    for t, ids in groups.items():
        keep = max((i for i in ids if i is not None), default=None)
        for i in ids:
            want[i, keep, len(ids), i == keep, hashlib.sha256(t.encode()).hexdigest()] += 1
    assert Counter((r["doc_id"], r["keep_id"], r["group_size"], r["kept"], r["text_sha256"]) for r in got) == want


def test_directory_doubles_where_full():
    depth, buckets = exact_dedup.grow_directory({0: 5, 1: 5, 9: 1}, 6, max_depth=4)
    assert depth == 4 and sum(hi - lo + 1 for lo, hi, _ in buckets) == 16
    assert [b for b in buckets if b[0] <= 1] == [(0, 0, 4), (1, 1, 4)]
    assert exact_dedup.grow_directory({3: 99}, 6, max_depth=4)[0] == 4
    assert exact_dedup.grow_directory({}, 1) == (0, [(0, (1 << 16) - 1, 0)])


def test_directory_splits_further_than_it_counts(docs, rows, monkeypatch):
    assert exact_dedup.directory({0: 9, 5: 1}, 2, 8)[:2] == [(0, 0, 3, 0, 9), (1, 8, 0, 9, 0)]
    monkeypatch.setattr(exact_dedup, "MAX_DEPTH", 2)
    log, entries = exact_dedup.build_index(docs, capacity=1)
    got = entries.collect()
    assert len(got) == len({low(t) for _, t in rows}) and sum(r["group_size"] for r in got) == len(rows)
    order = sorted(got, key=lambda r: r["key"] % (1 << 64))
    assert [r["bucket"] for r in order] == sorted(r["bucket"] for r in got) and len({r["bucket"] for r in got}) > len(got) // 3


def test_hot_text_is_dealt_over_owners(spark):
    rows = spark.range(3000).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 3 == 0, "Hot").otherwise(F.col("id").cast("string")).alias("text")).repartition(6)
    got = by_id(exact_dedup.exact_dedup(rows))
    assert got[0]["keep_id"] == 2997 and got[0]["group_size"] == 1000 and sum(r["kept"] for r in got.values()) == 2001


CLASH = ["_id", "_of", "all", "base", "row", "cand", "mark", "copies", "_x_0", "_x_id", "n", "value", "kept", "component", "fp", "key", "text_sha256", "rank"]


def test_kept_rows_and_clashing_names(docs, rows, spark):
    more = docs.select("doc_id", "text", *[F.lit(c).alias(c) for c in CLASH])
    labels = spark.createDataFrame([(i, 1, 0) for i in range(10, 40)], "doc_id long, quality long, toxic long")
    for f in (exact_dedup.keep_one, simhash.keep_one_each, pii.redact, lambda d: quality.keep_good(d, labels)):
        out = f(more)
        assert out.columns == more.columns and all(r[c] == c for r in out.select(*CLASH).collect() for c in CLASH)
        assert f(more.limit(0)).count() == 0
    for f in (exact_dedup.exact_dedup, simhash.simhash_components, license_scan.license_scan, pii.find_personal_data, passages.repeated_passages, ppm.ppm_scores, ppm.adaptive_scores):
        assert f(more).count() == f(docs).count()
    # One row of each text, and of each component, whatever is repeated or null.
    odd = spark.createDataFrame([(None, "a"), (None, "A"), (None, "b"), (1, "c"), (1, "c"), (1, "C"), (2, "c"), (3, None), (4, ""), (None, "c")], "doc_id long, text string")
    assert sorted((r["doc_id"] or 0, r["text"] or "") for r in exact_dedup.keep_one(odd).collect()) == [(0, "A"), (0, "b"), (2, "c"), (4, "")]
    apart = [(r["doc_id"], r["text"]) for r in simhash.keep_one_each(odd).collect()]
    of = {low(t): i for i, t in enumerate(["a", "b", "c", ""])}
    assert sorted(of[low(t)] for _, t in apart) == [0, 1, 2, 3] and {i for i, t in apart if low(t) == "c"} == {1} and (3, None) in apart


def test_simhash(docs, rows):
    def finger(t):
        w = split(low(t))
        if not w:
            return 0
        grams = [" ".join(w)] if len(w) < 3 else [" ".join(w[i : i + 3]) for i in range(len(w) - 2)]
        h = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
        return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))

    prints = [(i, finger(t)) for i, t in rows]
    comp = {f: {f} for _, f in prints}
    for a in list(comp):
        for b in list(comp):
            if (a ^ b).bit_count() <= 2 and comp[a] is not comp[b]:
                comp[a] |= comp[b]
                for x in comp[b]:
                    comp[x] = comp[a]
    least = lambda f: min((i for i, g in prints if g in comp[f] and i is not None), default=None)
    got = Counter((r["doc_id"], r["fingerprint"], r["component_id"]) for r in simhash.simhash_components(docs).collect())
    assert got == Counter((i, f"{f:016x}", least(f)) for i, f in prints)


def test_links_lose_none(spark):
    rng = random.Random(1)
    prints = {rng.getrandbits(64) for _ in range(300)}
    for f in list(prints):
        prints |= {f ^ 1 << rng.randrange(64), f ^ 1 << rng.randrange(64) ^ 1 << rng.randrange(64), f ^ 7 << rng.randrange(61)}
    signed = sorted(f - (1 << 64) if f >> 63 else f for f in prints)
    got = {(r["a"], r["b"]) for r in simhash.links_between(spark.createDataFrame([(f,) for f in signed], "fp long")).collect()}
    assert got == {(a, b) for i, a in enumerate(signed) for b in signed[i + 1 :] if ((a ^ b) & ((1 << 64) - 1)).bit_count() <= 2}


def test_components_of_a_long_path(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(100, 101)], "a long, b long")
    got = {r["node"]: r["component"] for r in connected_components(links).collect()}
    assert got == {**dict.fromkeys(range(41), 0), 100: 100, 101: 100}


def test_packing(docs, rows):
    tok = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    want = Counter()
    ids_of = {}
    for i, t in rows:
        ids = [*tok.encode(t or "", add_special_tokens=False).ids, 2]
        ids_of.setdefault(i, []).append(ids)
        want[i, len(ids)] += 1
    pieces = packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"), window=64, with_ids=True).collect()
    stream = {}
    for p in pieces:
        ids = np.frombuffer(p["ids"], "<u4").tolist()
        assert len(ids) == p["length"] and zlib.crc32(p["ids"]) == p["ids_crc32"] and 0 < p["offset"] + p["length"] <= 64
        assert any(ids == x[p["start"] : p["start"] + p["length"]] and len(x) == p["doc_tokens"] for x in ids_of[p["doc_id"]])
        at = p["sequence_id"] * 64 + p["offset"]
        assert at not in stream
        stream[at] = p["length"]
    at = 0
    while at in stream:
        at += stream[at]
    assert at == sum(n for (_, n), c in want.items() for _ in range(c)) == sum(stream.values())


def test_packing_encodes_like_the_library():
    rng = random.Random(5)
    letters = "abcXYZ ÀéñßΣσςİıſKǺ\u0302\u0307 12٣½ '’.,;!?<|>endoftext\t\n\x0b\x1c\u00a0\u2003日本語🙂ﬁǅ'S'LL"
    odd = ["".join(rng.choice(letters) for _ in range(rng.randrange(60))) for _ in range(3000)]
    odd += ["<|endoftext|> x<|endoftext|>, <|ENDOFTEXT|>.", "don't CAN'T won'T. it's.", "", "x" * 300_000, prose(rng, 300_000), "Wort, " * 200_000]
    for name, by_words in (("word_bpe_49k.json", True), ("byte_bpe_50k.json", False)):
        path = _tokenizer_assets.path(name)
        tok = Tokenizer.from_file(path)
        tok.no_truncation(), tok.no_padding()
        encoder = packing.WordEncoder(path)
        assert encoder.words == by_words
        for t, ids in zip(odd, encoder.ids(odd), strict=True):
            assert np.frombuffer(ids, "<u4").tolist() == tok.encode(t, add_special_tokens=False).ids, t[:60]


def test_byte_bpe(docs, rows):
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    tok = Tokenizer.from_file(path)
    got = byte_bpe.encode_decode(docs, path).collect()
    want = Counter()
    for i, t in rows:
        ids = tok.encode(t or "", add_special_tokens=False).ids
        want[i, tuple(ids), tok.decode(ids, skip_special_tokens=False)] += 1
    assert Counter((r["doc_id"], tuple(r["ids"]), r["decoded"]) for r in got) == want
    assert all(r["n_tokens"] == len(r["ids"]) for r in got)


def test_license_scan(docs, rows):
    got = by_id(license_scan.license_scan(docs))
    for i, t in rows:
        if i is None:
            continue
        w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low(t))
        found = [(k, x) for p, x in license_scan.BASE.items() for k in range(len(w)) if tuple(w[k : k + len(p)]) == p]
        r = got[i]
        assert (r["n_words"], r["n_base"], r["first_word"], r["last_word"]) == (len(w), len(found), min(found)[0] if found else None, max(found)[0] if found else None)
        assert r["base_labels"] == ",".join(sorted({x for _, x in found})) and set(r["base_labels"].split(",")) <= {*r["labels"].split(","), ""}
    scan = license_scan.Scanner().scan
    assert len(license_scan.rules()) > 250
    assert scan("Licensed under the Apache License, Version 2.0.")["labels"] == "apache,apache-2.0"
    assert "cc-by-nc-4.0" in scan("Licensed under CC BY-NC 4.0.")["labels"] and scan("plain words")["labels"] == ""
    assert [x["label"] for x in scan("GNU Lesser General Public License, version 2.1")["spans"]] == ["lgpl-2.1"]


def test_licenses_in_wrapped_notices():
    scan = license_scan.Scanner().scan
    text = "x\n/*\n * Licensed  under the\tApache\n * License,\n *\n * Version 2.0\n */ int a;  // not\n// proprietary and\n// confidential\n\n"
    kept = {x["label"]: text[x["start"] : x["end"]] for x in scan(text)["spans"]}
    assert kept["apache-2.0"] == "Licensed  under the\tApache\n * License,\n *\n * Version 2.0"
    assert kept["proprietary"] == "proprietary and\n// confidential"
    assert scan("covered by the LGPL")["labels"] == "lgpl" and scan("a mplx thing")["labels"] == ""
    own = "This program is free software; you can redistribute it and/or modify\nit under the terms of the GNU General Public License as published by the\nFree Software Foundation; either version 2 of the License, or (at your\noption) any later version."
    assert {"gpl", "gpl-2.0-or-later"} <= set(scan(own)["labels"].split(","))
    for some in ("", " ", "\n", "\n\n * ", "a\u00a0b", "#\n#\n# x", "a \r\n b", text, "  ** lead"):
        flat, new, old = license_scan.flattened(some)
        assert not re.search(r"[^\S ]", flat)
        assert all(flat[n : m - 1] == some[o : o + m - n - 1] for n, m, o in zip(new, [*new[1:], len(flat) + 1], old, strict=True))


def test_quality(docs, rows, spark):
    labels = spark.createDataFrame([(i, 1, 0) for i in range(10, 40)] + [(i, 0, 0) for i in range(60, 66)], "doc_id long, quality long, toxic long")
    got = by_id(quality.quality_rules(docs, labels))
    for i, t in rows:
        if i is None:
            continue
        t = t or ""
        w = split(t)
        grams = Counter(zip(w, w[1:], w[2:], strict=False))
        covered = {k + j for k in range(len(w) - 2) if grams[tuple(w[k : k + 3])] > 1 for j in range(3)}
        lines = [x for x in t.split("\n") if split(x)]
        want = (len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)), len(covered))
        r = got[i]
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == want, t[:50]
        assert r["base_failed"] == (len(w) < 50 or 100 * len(covered) > 50 * len(w))
        assert not (r["kept"] and r["base_failed"])
    assert all(got[i]["kept"] for i in range(10, 40))
    kept = quality.keep_good(docs, labels)
    assert kept.columns == docs.columns and kept.where("doc_id is not null").count() == sum(r["kept"] for r in quality.quality_rules(docs, labels).where("doc_id is not null").collect())


def test_quality_learns_from_all_labels(spark):
    rng = random.Random(8)
    rows = [(i, prose(rng, 60, WORDS if i % 3 else FREMD)) for i in range(300)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    named = [(i, 1 if i % 3 else 0, 0) for i in range(300)] + [(1000 + i, 0, 0) for i in range(25_000)]
    labels = spark.createDataFrame(named, "doc_id long, quality long, toxic long")
    # More labels than any sample once took: the model sees every labelled document, so labels of other documents change nothing.
    some = lambda x: {r["doc_id"]: (r["llr"], r["kept"]) for r in quality.quality_rules(docs, x).collect()}
    got = some(labels)
    assert got == some(labels.where("doc_id < 300"))
    assert all(kept == bool(i % 3) for i, (_, kept) in got.items())


def test_ranks_are_exact(spark):
    rng = random.Random(9)
    values = [rng.gauss(0, 1) for _ in range(3000)] + [0.25] * 500 + [1e9]
    scores = spark.createDataFrame([(1, v) for v in values] + [(0, -0.5), (0, 5.0)], "quality int, llr double")
    for rank in (0, 1, 7, 1500, len(values) - 1):
        assert quality.ranked(scores.where("quality = 1"), rank) == sorted(values)[rank]
    top = sorted(values)[int(len(values) * 0.4)]
    assert quality.fit_threshold(scores, 0.4) == (top - 0.5) / 2 and quality.fit_threshold(scores.where("quality = 0")) == float("-inf")


def test_workers_hold_one_owners_cache():
    common.worker_cache("one")["words"] = 1
    assert common.worker_cache("one") == {"words": 1} and common.worker_cache("two") == {} and common.worker_cache("one") == {}


def test_ppm(docs, rows):
    order = ppm.ORDER
    train = [low(t) for i, t in rows if i is not None and zlib.crc32(str(i).encode()) % 10]
    counts, paths = Counter(), [defaultdict(Counter) for _ in range(order + 1)]
    symbols = lambda t: [0] * order + [b + 1 for b in t.encode()] + [0]
    for t in train:
        counts.update([*split(t), None])
        s = symbols(t)
        for p in range(order, len(s)):
            for k in range(order + 1):
                paths[k][tuple(s[p - k : p])][s[p]] += 1
    n, v = sum(counts.values()), len(counts)

    def score(t):
        s, out = symbols(t), 0.0
        for p in range(order, len(s)):
            gone = set()
            for k in range(order, -1, -1):
                live = {x: c for x, c in paths[k].get(tuple(s[p - k : p]), {}).items() if x not in gone}
                if not live:
                    continue
                if s[p] in live:
                    out += math.log10((live[s[p]] - ppm.DISCOUNT) / sum(live.values()))
                    break
                out += math.log10(ppm.DISCOUNT * len(live) / sum(live.values()))
                gone |= live.keys()
            else:
                out -= math.log10(257 - len(gone))
        return out

    for hot in (1 << 20, 10):  # nearly all paths sent to tasks, and nearly all joined
        got = by_id(ppm.ppm_scores(docs, hot_paths=hot, hot_words=hot))
        for i, t in rows:
            if i is None:
                continue
            w = [*split(low(t)), None]
            r = got[i]
            assert (r["n_tokens"], r["n_known"], r["train_tokens"], r["held_out"]) == (len(w), sum(counts[x] > 0 for x in w), n, zlib.crc32(str(i).encode()) % 10 == 0)
            assert r["base_score"] == pytest.approx(sum(math.log10((counts[x] + 0.1) / (n + 0.1 * (v + 1))) for x in w))
            assert r["score"] == pytest.approx(score(low(t)), rel=1e-9)


def test_adaptive_ppm_shrinks_repeats():
    assert ppm.adaptive_score("") == pytest.approx(-math.log10(257))
    assert ppm.adaptive_score("abcabcabc" * 20) > 3 * ppm.adaptive_score("abcabcabc")


def test_passages(docs, rows):
    flagged = passages.repeated_passages(docs).collect()
    where = defaultdict(set)
    seen = {}
    for i, t in set(rows):
        if i is not None:
            seen[i] = split(low(t))
            for p in range(len(seen[i]) - 49):
                where[tuple(seen[i][p : p + 50])].add(i)
    spans = defaultdict(list)
    for r in flagged:
        spans[r["doc_id"]].append((r["start_word"], r["end_word"]))
    for own in where.values():
        if len(own) > 1:
            assert own <= spans.keys()
    for i, w in seen.items():
        for p in range(len(w) - 49):
            if len(where[tuple(w[p : p + 50])]) > 1:
                assert any(a <= p and p + 50 <= b for a, b in spans[i])
    clean = set(range(30, 44))
    assert not clean & spans.keys()


def test_near_copies_of_passages_against_brute_force(spark):
    """Every pair of documents that are alike somewhere is linked, directly or through representatives, and no other."""
    rng = random.Random(11)
    fresh = lambda n: [f"w{rng.randrange(5000)}" for _ in range(n)]
    sources = [fresh(rng.randrange(60, 200)) for _ in range(12)]
    texts, hot = [], fresh(20)
    for n in range(240):
        own = list(rng.choice(sources))
        for _ in range(rng.randrange(6)):
            k = rng.randrange(len(own))
            own[k : k + rng.choice([0, 1, 1, 1])] = fresh(rng.choice([0, 1, 1, 2]))
        texts.append(" ".join(fresh(rng.randrange(0, 90)) + own + fresh(rng.randrange(0, 90)) + (hot if n % 2 else [])))
    texts += texts[:10] + [" ".join(fresh(300) + hot) for _ in range(40)]
    got = passages.repeated_passages(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()
    h, firsts = passages.shingles(passages.Buffer(texts))
    code = [(h[a:b] >> np.uint64(32)).astype(np.uint32) for a, b in zip(firsts[:-1], firsts[1:], strict=True)]
    sets = [set(c.tolist()) for c in code]
    alike = {(i, j) for i in range(len(texts)) for j in range(i) if len(sets[i] & sets[j]) >= passages.SHARED and (passages.like_runs(code[i], code[j]) or passages.like_runs(code[j], code[i]))}
    root = {}

    def find(x):
        while root.setdefault(x, x) != x:
            x = root[x]
        return x

    for r in got:
        i, j = r["doc_id"], r["other_id"]
        assert i != j and (max(i, j), min(i, j)) in alike
        assert r["end_word"] - r["start_word"] >= 45 and r["other_end"] <= len(texts[j].split())
        root[find(i)] = find(j)
    linked = sum(find(i) == find(j) for i, j in alike)
    assert len(alike) > 500 and linked >= 0.95 * len(alike)
    assert {r["doc_id"] for r in got} >= {i for p in alike for i in p} - {i for p in alike if find(p[0]) != find(p[1]) for i in p}


def test_holders_like_one_another_but_not_like_their_representative_are_linked(spark):
    """Pairs that share 45 shingles, 40 of which many documents hold that are like none of them."""
    rng = random.Random(5)
    fresh = lambda n: [f"w{rng.randrange(10**6)}" for _ in range(n)]
    hot = fresh(44)
    texts = []
    for _ in range(60):
        more = fresh(5)
        texts += [" ".join(fresh(40) + hot + more + fresh(40)) for _ in range(2)]
    texts += [" ".join(fresh(40) + hot + fresh(40)) for _ in range(60)]
    got = passages.repeated_passages(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()
    linked = {tuple(sorted((r["doc_id"], r["other_id"]))) for r in got}
    assert linked == {(2 * i, 2 * i + 1) for i in range(60)}


def test_holders_are_paired_across_buckets_and_classes():
    rng = np.random.default_rng(2)
    fresh = lambda n: rng.integers(0, 1 << 32, n, dtype=np.uint32)
    base, other = fresh(60), fresh(60)
    near = base.copy()
    near[[20, 40]] = fresh(2)
    lines = [np.concatenate([base[:40], fresh(30)]) for _ in range(20)]
    code = [x.tobytes() for x in [base, near, base, other, *lines]]
    n = len(code)
    pairs = lambda of, bucket, within: {tuple(sorted(p)) for p in passages.like_holders(list(range(n)), of, bucket, code, within)}
    assert pairs(list(range(n)), [0] * n, True) == {(0, 1), (0, 2)}
    assert pairs([0, 0, 0, *range(3, n)], [0] * n, True) == set()
    assert pairs(list(range(n)), [0, 1, 0, *[1] * (n - 3)], False) == {(0, 1)}


def test_compact_windows_hold_every_run_once():
    rng = np.random.default_rng(4)
    h = rng.integers(1, 1 << 60, 300, dtype=np.uint64)
    firsts = np.array([0, 40, 40, 47, 300])
    size = 8
    at, left, right = passages.compact_windows(h, firsts, size)
    for a, b in zip(firsts[:-1], firsts[1:], strict=True):
        for i in range(a, b):
            for j in range(i + size - 1, b):
                inside = (left <= i) & (i <= at) & (at <= j) & (j <= right)
                assert inside.sum() == 1 and h[at[inside][0]] == h[i : j + 1].min()


def plain_spans(t):
    kinds = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}
    out = []
    for k, (kind, p) in enumerate(kinds.items()):
        for m in re.finditer(p, t):
            d = re.sub("[^0-9]", "", m[0])
            total = sum(x if j % 2 == 0 else sum(divmod(2 * x, 10)) for j, x in enumerate(map(int, reversed(d))))
            good = {"email": True, "ip": kind != "ip" or all(int(x) <= 255 for x in m[0].split(".")), "card": 14 <= len(d) <= 19 and total % 10 == 0, "phone": 10 <= len(d) <= 15}[kind]
            if good:
                out.append((m.start(), k, m.end(), kind))
    return [(kind, a, b) for a, _, b, kind in sorted(out)]


def test_personal_data(docs, rows, spark):
    rng = random.Random(8)
    more = ["".join(rng.choice("ab1234 .@+-()") for _ in range(200)) for _ in range(150)]
    both = docs.select("doc_id", "text").union(spark.createDataFrame(list(enumerate(more, 1000)), "doc_id long, text string"))
    got = by_id(pii.find_personal_data(both))
    for i, t in [*rows, *enumerate(more, 1000)]:
        if i is not None:
            assert [(s["kind"], s["start"], s["end"]) for s in got[i]["base"]] == plain_spans(t or ""), t
            assert {tuple(s) for s in got[i]["base"]} <= {tuple(s) for s in got[i]["all"]}
    clean = pii.redact(docs)
    assert clean.columns == docs.columns and clean.count() == len(rows)
    text = {r["doc_id"]: r["text"] for r in clean.collect()}
    assert "<email>" in text[[i for i, t in rows if t and t.startswith("Mail")][0]] and ", <card>, 4111111111111112" in str(text)


def test_labelers_are_weighed_by_agreement():
    y, n, a = pii.YES, pii.NO, pii.ABSTAIN
    soft = pii.fit_labelers({(0, (y, y, y, a)): 500, (0, (n, n, a, n)): 500, (0, (y, y, a, a)): 50, (0, (n, a, a, n)): 30})
    assert soft[0, (y, y, y, a)] > 0.95 and soft[0, (n, n, a, n)] < 0.05 and soft[0, (y, y, a, a)] > 0.5 > soft[0, (n, a, a, n)]


def test_language_id(spark):
    rng = random.Random(2)
    rows = [(i, prose(rng, 80, WORDS if i % 2 else FREMD), "en" if i % 2 else "de") for i in range(300)]
    rows += [(1000, None, "en"), (1001, "", None), (1002, "12 34 --", "de"), (1003, "die und der", None), (None, "the of and", "en")]
    got = by_id(language_id.identify_languages(spark.createDataFrame(rows, "doc_id long, text string, lang string")))
    assert all(got[i]["lang_pred"] == x for i, _, x in rows[:300])
    assert [got[i]["lang_pred"] for i in (1000, 1001, 1002)] == ["und"] * 3 and got[1003]["lang_pred"] == "de"
    assert all(got[i]["held_out"] == (zlib.crc32(str(i).encode()) % 5 == 0) and 0 <= got[i]["score"] <= 1 for i in range(300))


def test_fit_sample_spans_whole_texts_and_languages(spark):
    text = " " + " ".join(f"w{i}" for i in range(1000))
    got = spark.createDataFrame([(text,), ("a  b\nc",)], "t string").select(language_id.spread_words("t", 192).alias("x")).collect()
    words = [int(w[1:]) for w in got[0]["x"].split()]
    assert len(words) == 192 and words[0] == 0 and words[-1] == 999 and words == sorted(set(words))
    assert all(words[i + 7] == words[i] + 7 for i in range(0, 192, 8)) and max(b - a for a, b in zip(words, words[1:], strict=False)) < 50
    assert got[1]["x"] == "a b c"
    assert language_id.quotas({"a": 900, "b": 50, "c": 900}, 400) == {"b": 50, "a": 175, "c": 175} and language_id.quotas({}, 5) == {}


def test_marginals_match_enumeration():
    from itertools import product

    rng = np.random.default_rng(0)
    scores, move = rng.normal(size=(7, 3)), rng.normal(size=(3, 3))
    old, language_id.SEGMENT = language_id.SEGMENT, 2
    try:
        got = language_id.marginals(scores, move, np.array([5, 2]))
    finally:
        language_id.SEGMENT = old
    for lo, hi in ((0, 5), (5, 7)):
        p = np.zeros((hi - lo, 3))
        for path in product(range(3), repeat=hi - lo):
            w = math.exp(sum(scores[lo + t, s] for t, s in enumerate(path)) + sum(move[a, b] for a, b in zip(path, path[1:], strict=False)))
            for t, s in enumerate(path):
                p[t, s] += w
        assert np.allclose(got[lo:hi], p / p.sum(axis=1, keepdims=True))


def test_empty_tables(docs, spark):
    none = docs.limit(0)
    path = _tokenizer_assets.path("word_bpe_49k.json")
    runs = [exact_dedup.exact_dedup, simhash.simhash_components, license_scan.license_scan, ppm.ppm_scores, pii.find_personal_data, passages.repeated_passages, language_id.identify_languages, ppm.adaptive_scores]
    assert [f(none).count() for f in runs] == [0] * len(runs)
    assert packing.pack(none, path).count() == 0 and quality.quality_rules(none, None).count() == 0
    assert byte_bpe.encode_decode(none, _tokenizer_assets.path("byte_bpe_50k.json")).count() == 0


def test_spans_are_json(docs):
    row = license_scan.license_scan(docs.where("text like '%MIT%'")).withColumn("spans", F.to_json("spans")).first()
    assert isinstance(json.loads(row["spans"]), list)


def test_rows_of_other_keys_never_pass_the_join_with_heavy_ones(spark):
    rows = common.written(spark.range(5000).select(F.when(F.col("id") < 3000, 7).otherwise(F.col("id")).alias("value"), "id"), "heavy-rows")
    table = common.written(rows.groupBy("value").agg(F.count(F.lit(1)).alias("n")).where("value < 4000"), "heavy-keys")
    got = common.meet_with_heavy(rows, table, "value", "n", 5000)
    assert sorted(map(tuple, got.collect())) == sorted((7 if i < 3000 else i, i, 3000 if i < 3000 else 1) for i in range(4000))
    assert "LeftOuter" not in got._jdf.queryExecution().optimizedPlan().toString()
    assert common.meet_with_heavy(rows.where("value = 9"), table, "value", "n", 10**7).count() == 0
