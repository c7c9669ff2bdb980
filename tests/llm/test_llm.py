"""The training-data operators against brute force, on odd rows and on the smallest tables."""

import hashlib
import random
import re
import zlib
from collections import Counter

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from edgecube.llm import context_hash, decontaminate, language_id, line_dedup, mixing, near_dedup, pii, sharding, simhash, substring_dedup, token_count

SF = "/root/testdata/sf0.001"
COLS = ["doc_id", "text"]


def docs_of(df):
    return [(r.doc_id, r.text) for r in df.select(*COLS).collect()]


@pytest.fixture(scope="module")
def small(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


# --- token counts


def test_tokens_match_the_library(spark, odd, small):
    from edgecube import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    lib = Tokenizer.from_file(path)
    for df in (odd, small):
        got = Counter((r.doc_id, r.n_bytes, r.n_tokens) for r in token_count.count_tokens(df, path).collect())
        want = Counter((i, len((t or "").encode()), len(lib.encode(t or "", add_special_tokens=False).ids)) for i, t in docs_of(df))
        assert got == want


def test_splitter_agrees_on_every_known_character():
    from tokenizers.pre_tokenizers import ByteLevel

    lib, split = ByteLevel(add_prefix_space=False), token_count.splitter()
    known = re.compile(f"[{token_count.KNOWN}]")
    for cp in range(0x10000):
        c = chr(cp)
        if not 0xD800 <= cp <= 0xDFFF and known.match(c):
            t = f"a{c}1 {c}{c} ."
            ends = [e for _, (_, e) in lib.pre_tokenize_str(t)]
            assert np.cumsum([len(x) for x in split.findall(t)]).tolist() == ends, hex(cp)


# --- substrings


def brute_repeats(texts, length):
    seen = Counter(b[i : i + length] for b in texts for i in range(len(b) - length + 1))
    for b in texts:
        gone = np.zeros(len(b), bool)
        for i in range(len(b) - length + 1):
            if seen[b[i : i + length]] > 1:
                gone[i : i + length] = True
        yield gone


def test_suffix_order():
    rng = random.Random(5)
    for _ in range(120):
        a = np.array([rng.randint(1, rng.choice([1, 2, 9])) for _ in range(rng.randint(1, 50))])
        assert substring_dedup.suffix_order(a).tolist() == sorted(range(len(a)), key=lambda i: a[i:].tolist())


@pytest.mark.parametrize("many", [2000, 1])
def test_substrings_match_brute_force(spark, odd, many, monkeypatch):
    monkeypatch.setattr(substring_dedup, "MANY", many)
    rng = random.Random(2)
    base = "".join(rng.choice("abcdef ") for _ in range(900))
    rows = [(i, base[rng.randint(0, 400) :][: rng.randint(30, 500)] + str(i) * rng.randint(0, 3)) for i in range(25)]
    rows += [(100 + r[0] if r[0] is not None else None, r[1]) for r in docs_of(odd) if r[1] is None or len(r[1]) < 3000]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = Counter((r.doc_id, r.n_bytes, r.n_removed, r.n_spans, bytes(r.kept)) for r in substring_dedup.drop_repeats(df, 60).collect())
    texts = [(t or "").encode() for _, t in rows]
    want = Counter()
    for (i, _), b, gone in zip(rows, texts, brute_repeats(texts, 60), strict=True):
        runs = int((np.diff(np.concatenate([[0], gone.astype(int)])) == 1).sum())
        want[i, len(b), int(gone.sum()), runs, bytes(np.frombuffer(b, np.uint8)[~gone])] += 1
    assert got == want


def test_anchors_do_not_depend_on_the_texts_beside(monkeypatch):
    grams = substring_dedup.Anchors.grams
    monkeypatch.setattr(substring_dedup.Anchors, "grams", lambda self, x: grams(self, x) & np.uint64(0xFFFF))  # hashes that lie close together
    rng = np.random.default_rng(3)
    text, other = rng.integers(97, 123, 300, dtype=np.uint8), rng.integers(97, 123, 5000, dtype=np.uint8)
    find = substring_dedup.Anchors(60)
    alone = find.slices(text, np.array([300]))
    beside = find.slices(np.concatenate([text, other]), np.array([300, 5300]))
    own = beside[0] < 300
    for a, b in zip(alone, beside, strict=True):
        assert a.tolist() == b[own].tolist()


def test_equal_slices_in_a_row_are_one_record(spark):
    rows = [(1, "word pair " * 300), (2, "tail " + "word pair " * 40), (3, "pair " * 14 + "word pair " * 9), (4, "word pair " * 6), (5, "other text " * 3)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    keyed = df.select(F.col("doc_id").alias("__k1"), F.col("doc_id").alias("__k2"), F.col("text").alias("__text"))
    slices = substring_dedup.find_slices(keyed, 60).where("k1 = 1").collect()
    assert len(slices) < 10 and sum(r.n * r.times for r in slices) == 3000 - 60 + 1
    texts = [t.encode() for _, t in rows]
    got = {r.doc_id: (r.n_removed, r.n_spans, bytes(r.kept)) for r in substring_dedup.drop_repeats(df, 60).collect()}
    for (i, _), b, gone in zip(rows, texts, brute_repeats(texts, 60), strict=True):
        runs = int((np.diff(np.concatenate([[0], gone.astype(int)])) == 1).sum())
        assert got[i] == (int(gone.sum()), runs, bytes(np.frombuffer(b, np.uint8)[~gone])), i


def test_many_slices_of_one_anchor_are_split():
    rng = random.Random(4)
    find = substring_dedup.Anchors(60)
    base = bytes(rng.choice(b"abcdefgh") for _ in range(400))
    first, last, f = find.slices(np.frombuffer(base, np.uint8), np.array([400]))
    i = int(np.argmax(last - first))
    slices = set()
    while len(slices) < 400:  # near copies: one byte changed, the anchor kept
        t = bytearray(base)
        t[rng.randrange(first[i], last[i] + 60)] = 122
        a, z, g = find.slices(np.frombuffer(bytes(t), np.uint8), np.array([400]))
        slices |= {(bytes(t[p : q + 60]), int(q - p + 1)) for p, q, v in zip(a, z, g, strict=True) if v == f[i]}
        base = bytes(t) if rng.random() < 0.02 and f[i] in g else base
    groups = {}
    for piece, n in slices:
        for group, lo, block in substring_dedup._blocks(piece, n, int(f[i]), find):
            assert piece[lo : lo + len(block)] == block
            groups.setdefault(group, set()).add(block)
    assert max(map(len, groups.values())) < 100
    where = {}
    for group, blocks in groups.items():
        for block in blocks:
            for k in range(len(block) - 59):
                where.setdefault(block[k : k + 60], set()).add(group)
    assert set(where) == {piece[k : k + 60] for piece, n in slices for k in range(n)}
    assert all(len(v) == 1 for v in where.values())


# --- lines


def test_lines_match_brute_force(spark, odd):
    runs = line_dedup.LineRuns(spark, fanout=2, buckets=2)
    rows = docs_of(odd)
    for part in (0, 1, 2):
        runs.add(odd.where(F.pmod(F.xxhash64("doc_id"), F.lit(3)) == part))
    got = Counter((r.doc_id, r.n_lines, r.n_dropped, r.kept) for r in runs.drop_frequent(odd, 2).collect())
    key = lambda line: line.strip(" \t\n\x0b\x0c\r").encode().lower().decode()
    count = Counter(k for _, t in rows for k in {key(x) for x in (t or "").split("\n")} if k)
    want = Counter()
    for i, t in rows:
        lines = (t or "").split("\n")
        kept = [x for x in lines if count[key(x)] < 2]
        want[i, len(lines), len(lines) - len(kept), "\n".join(kept)] += 1
    assert got == want


def test_lines_seen_before_go(spark):
    runs = line_dedup.LineRuns(spark, fanout=2, buckets=2)
    one = spark.createDataFrame([(1, "a\nb")], "doc_id bigint, text string")
    two = spark.createDataFrame([(2, "b\nc")], "doc_id bigint, text string")
    assert runs.drop_seen(one).first().kept == "a\nb"
    assert runs.drop_seen(two).first().kept == "c"
    assert runs.drop_seen(two).first().kept == ""


# --- fingerprints


def brute_simhash(t):
    words = re.findall(r"[^\x20\x09-\x0D]+", (t or "").encode().lower().decode())
    runs = [" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or ([" ".join(words)] if words else [])
    h = [simhash.xxh64_intdigest(x.encode(), 42) for x in runs]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_simhash_groups(spark, odd, small):
    for df in (odd, small):
        rows = docs_of(df)
        prints = [brute_simhash(t) for _, t in rows]
        root = list(range(len(rows)))

        def find(x, root=root):
            while root[x] != x:
                x = root[x]
            return x

        for a in range(len(rows)):
            for b in range(a):
                if (prints[a] ^ prints[b]).bit_count() <= 3:
                    root[find(a)] = find(b)
        low = {}
        for j, (i, _) in enumerate(rows):
            if i is not None:
                low[find(j)] = min(low.get(find(j), i), i)
        want = Counter((i, prints[j], low.get(find(j))) for j, (i, _) in enumerate(rows))
        assert Counter((r.doc_id, r.fp & (1 << 64) - 1, r.component_id) for r in simhash.near_groups(df, 3, 3).collect()) == want


def test_blocks_meet_every_close_pair():
    rng = random.Random(1)
    for n in (10, 10**5, 10**9):
        b, masks = simhash.blocks_for(n, 3)
        for _ in range(50):
            flips = sum(1 << i for i in rng.sample(range(64), 3))
            assert any(flips & m == 0 for m in masks)


def test_forest_connects():
    rng = np.random.default_rng(3)
    x = rng.integers(0, 1 << 12, 300).astype(np.uint64)
    links = simhash._forest(x, 1)
    assert len(links) < 300
    assert all(int(x[a] ^ x[b]).bit_count() <= 1 for a, b in links)


def test_context_hash(odd):
    rows = docs_of(odd)
    order = sorted(rows, key=lambda r: (r[0] is None, -(r[0] or 0), r[1] is not None, r[1] or ""))
    want = Counter()
    for (i, t), (_, n) in zip(order, order[1:] + order[:1], strict=True):
        t, n = t or "", n or ""
        third = len(t) // 3
        edited = t[: len(t) - third] + n[:third]
        a, b, c = map(context_hash.fingerprint, (t, edited, n))
        want[i, len(t), hashlib.sha256(edited.encode()).hexdigest(), a, context_hash.likeness(a, b), context_hash.likeness(a, c)] += 1
    for part in (1000, 4):
        got = context_hash.fingerprint_edits(odd, part_rows=part).collect()
        assert Counter((r.doc_id, r.n_chars, r.edited_sha256, r.fingerprint, r.near_edited, r.near_next) for r in got) == want


def test_common_length():
    assert context_hash.common_length("abcde", "xbxdx") == 2
    assert context_hash.common_length("", "a") == 0


# --- personal data


def plain_spans(t):
    out = []
    for kind, p in (("email", pii._MAIL), ("ip", pii._IP), ("card", pii._CARD), ("phone", pii._PHONE)):
        for m in p.finditer(t):
            d = re.sub(r"\D", "", m.group())
            ok = {"email": True, "ip": kind == "ip" and all(int(x) <= 255 for x in m.group().split(".")), "card": 12 <= len(d) <= 19 and pii.luhn(d), "phone": 9 <= len(d) <= 15}
            if ok[kind]:
                out.append((*m.span(), kind))
    return sorted(out, key=lambda x: (x[0], pii.BASE.index(x[2])))


def test_pii_base(small):
    extra = ["a@b@c.com", "a@b.com@c.org x@@y.z", "1.2.3.4.5.6.7.8", "4111 1111 1111 1111 and 4111-1111-1111-1112", "+1 (234) 555-6789)", "é@ü.com", "", "@", "999.1.1.1"]
    for t in extra + [t for _, t in docs_of(small) if t]:
        assert pii.base_spans(t) == plain_spans(t)


def test_pii_query_shape(odd, none):
    got = pii.find_pii(odd, None)
    assert got.count() == odd.count()
    assert got.where("doc_id = 14").first().spans.startswith("email:")
    assert pii.find_pii(none, pii.fit(none)).count() == 0


def test_pii_adds_obfuscated():
    rng = random.Random(0)
    name = lambda n: "".join(rng.choice("abcdefghij") for _ in range(n))
    texts = []
    for _ in range(400):
        mail = f"{name(rng.randint(2, 9))}.{name(rng.randint(2, 7))}@{name(rng.randint(3, 9))}.example.com"
        texts.append(f"{name(6)} {mail} {name(rng.randint(18, 30))} +1 ({rng.randint(200, 999)}) 555-{rng.randint(1000, 9999)} {name(4)}")
    fitted = pii.train(texts)
    t = "please contact jane.roe (at) mail7 [dot] example [dot] com today"
    base, every = pii.all_spans(t, fitted)
    assert base == [] and [k for _, _, k in every] == ["name_at"]


# --- language


def test_language_code_lengths_are_exact():
    samples = {"x": [b"the cat sat on the mat " * 5], "y": [b"der hund und die katze " * 5]}
    m = language_id.Model(samples)
    text = "the hund é sat".encode()
    for j, g in enumerate(m.langs):
        count = [{} for _ in range(5)]
        for s in samples[g]:
            b = b"\n" * 4 + s
            for i in range(4, len(b)):
                for k in range(5):
                    count[k].setdefault(b[i - k : i], Counter())[b[i]] += 1
        total, b = 0.0, b"\n" * 4 + text
        for i in range(4, len(b)):
            for k in range(4, -1, -1):
                c = count[k].get(b[i - k : i])
                if c is None:
                    continue
                n, d = sum(c.values()), len(c)
                if b[i] in c:
                    total -= np.log2(c[b[i]] / (n + d))
                    break
                total -= np.log2(d / (n + d))
            else:
                total += 8
        assert abs(m.bits([text])[0][j] - total) < 1e-2
    assert np.allclose(m.bits([text * 9])[0], m.bits([text * 9], block=16)[0], atol=1e-2)


def test_language_held_out(spark, small, odd, none):
    model = language_id.train(small.where(~language_id.held_out()))
    got = language_id.identify(small, model).join(small.select("doc_id", "lang"), "doc_id").where(language_id.held_out())
    n, right = got.count(), got.where("lang = lang_pred").count()
    assert right / n > 0.95
    rows = {r.doc_id: r for r in language_id.identify(odd, model).collect()}
    assert rows[0].lang_pred == rows[1].lang_pred == rows[2].lang_pred == "und"
    assert language_id.identify(odd, language_id.train(none)).where("lang_pred <> 'und'").count() == 0
    kept = language_id.keep_known(odd, model)
    assert kept.columns == odd.columns and kept.where("text is null").count() == 0


# --- mixing


def test_rates_reach_targets(spark):
    rng = np.random.default_rng(0)
    p = np.round(rng.dirichlet([0.3, 0.3, 0.3], 400), 3)
    df = spark.createDataFrame([(int(n), *map(float, x)) for n, x in zip(rng.integers(10, 500, 400), p, strict=True)], "n_tokens bigint, p_0 double, p_1 double, p_2 double")
    total = df.agg(*[F.sum(F.col("n_tokens") * F.col(f"p_{j}")) for j in range(3)]).first()
    want = [total[0] * 0.5, total[1] * 1.2, total[2]]
    rates, reached, _ = mixing.fit_rates(df, want, rounds=60, tolerance=1e-4)
    assert np.allclose(reached, want, rtol=0.02)
    assert rates.where("rate < 0").count() == 0


def test_rates_of_blurred_posteriors_reach_targets(spark):
    """Domains that overlap need more than a few plain steps; targets out of reach are said to be."""
    rng = np.random.default_rng(2)
    p = np.round(rng.dirichlet([8, 8, 8], 300), 3)
    n = rng.integers(10, 500, 300)
    df = spark.createDataFrame([(int(m), *map(float, x)) for m, x in zip(n, p, strict=True)], "n_tokens bigint, p_0 double, p_1 double, p_2 double")
    total = n @ p
    r = np.clip(1 + (p - p.mean(0)) @ [9.0, -6.0, -3.0], 0, None)  # some rates at zero: known to be in reach
    want = ((n * r) @ p).tolist()
    rates, reached, _ = mixing.fit_rates(df, want)
    assert np.abs(np.array(reached) - want).max() <= 1e-3 * sum(want)
    assert rates.where("rate < 0").count() == 0
    with pytest.warns(UserWarning, match="do not meet"):
        mixing.fit_rates(df, [0.0, float(total.sum()), 0.0])


def test_mixing_on_odd_rows(spark, odd, none):
    labels = spark.createDataFrame([(8, 1, 0), (9, 0, 1), (5, 1, None), (None, 1, 0)], "doc_id bigint, quality int, toxic int")
    got = mixing.mix(odd, labels, mixing.label_domain(), {"toxic": 0.0})
    assert got.count() == odd.count()
    assert mixing.mix(none, labels.limit(0), mixing.label_domain(), None).count() == 0


# --- leaks


def test_leaks_are_found(spark, small, odd, none):
    bench = spark.read.parquet(f"{SF}/benchmark.parquet")
    items = {r.item_id: r.text for r in bench.collect()}
    words = lambda t: re.findall(r"\w+", (t or "").lower())
    planted = [(10_000 + k, "intro words here " + t + " and an end") for k, t in list(items.items())[:8]]
    para = [(20_000 + k, "start " + " ".join(w for j, w in enumerate(words(t)) if j % 7) + " stop") for k, t in list(items.items())[:8]]
    df = small.select(*COLS).unionByName(spark.createDataFrame(planted + para, "doc_id bigint, text string"))
    got = {(r.doc_id, r.item_id) for r in decontaminate.find_leaks(df, bench).collect()}
    assert {(i, i % 10_000) for i, _ in planted + para} <= got
    runs = {k: set(zip(*[words(t)[i:] for i in range(5)], strict=False)) for k, t in items.items()}
    for i, t in docs_of(small):
        own = set(zip(*[words(t)[j:] for j in range(5)], strict=False))
        for k, r in runs.items():
            share = len(own & r) / max(1, len(r))
            assert share < 0.7 or (i, k) in got
            assert (i, k) not in got or share > 0.2
    assert decontaminate.find_leaks(odd, bench).count() == 0
    assert decontaminate.find_leaks(none, bench).count() == 0
    assert decontaminate.find_leaks(odd, bench.limit(0)).count() == 0


def plain_searcher(items):
    """Items found by words alone: equal weights, random directions."""
    idf = np.ones(decontaminate.TERMS, np.float32)
    latent = np.random.default_rng(0).standard_normal((decontaminate.TERMS, decontaminate.RANK)).astype(np.float32)
    return decontaminate.Searcher(items, latent, idf, decontaminate.COSINE, decontaminate.LCS, decontaminate.LCS_WITH_ANSWER)


def test_long_items_are_found():
    rng = random.Random(3)
    words = lambda n: [f"w{rng.randint(0, 5000)}" for _ in range(n)]
    items = [(k, words(n)) for k, n in enumerate([96, 150, 200, 275, 300, 400, 1500] * 3)]
    texts = [" ".join(words(120) + w + words(120)) for _, w in items]
    texts += [" ".join(words(120) + [x if rng.random() < 0.8 else f"x{rng.randint(0, 10**9)}" for x in w] + words(120)) for _, w in items]
    found = {(t, i) for t, i, *_ in plain_searcher([(k, " ".join(w)) for k, w in items]).search(texts)}
    assert found == {(j, j % len(items)) for j in range(len(texts))}


def test_leaks_in_long_documents_match_brute_force():
    """Items, whole and with words replaced, deep in other text: as the subsequence says in every stretch of 1.5 item lengths."""
    rng = random.Random(9)
    words = lambda n: [f"w{min(rng.randint(0, 3000), rng.randint(0, 3000))}" for _ in range(n)]
    items = [words(n) for n in (1, 2, 3, 8, 8, 16, 30, 59)]
    texts = [words(rng.randint(200, 1500)) for _ in range(120)]
    for j, t in enumerate(texts):
        keep = rng.choice([1.0, 0.8, 0.7, 0.65])
        at = rng.randint(0, len(t))
        t[at:at] = [x if rng.random() < keep else f"x{rng.randint(0, 10**9)}" for x in items[j % 8]]
    want = set()
    for j, t in enumerate(texts):
        for k, w in enumerate(items):
            span = len(w) if len(w) < 3 else len(w) + len(w) // 2 + 2
            for a in range(max(1, len(t) - span + 1)):
                near = t[a : a + span]
                if len(set(w) & set(near)) < 0.3 * len(set(w)):
                    continue
                n = decontaminate.lcs(w, near) / len(w)
                if n >= (1 if len(w) < 3 else 0.6) or (len(w) > 2 and n >= 0.5 and decontaminate.lcs(w[-5:], near) / len(w[-5:]) >= 0.8):
                    want.add((j, k))
                    break
    got = {(j, k) for j, k, *_ in plain_searcher([(k, " ".join(w)) for k, w in enumerate(items)]).search([" ".join(t) for t in texts])}
    assert {x for x in want if x[1] < 2} == {x for x in got if x[1] < 2}
    assert got <= want and len(got) >= 0.98 * len(want)


def test_repeated_words_make_no_candidate(monkeypatch):
    """A word counts no more often than the item has it, so a text of one repeated word is not compared at all."""
    tried = []
    monkeypatch.setattr(decontaminate.Searcher, "confirm", lambda self, h, k: tried.append(k))
    item = [f"w{i}" for i in range(20)]
    texts = ["w3 " * 300, "w5 w6 " * 150, " ".join(item)]
    plain_searcher([(1, " ".join(item))]).search(texts[:2])
    assert not tried
    plain_searcher([(1, " ".join(item)), (2, " ".join(item[:10] * 2))]).search(texts[2:])
    assert tried == [0, 1]


@pytest.mark.parametrize("terms", [5, 3000])
def test_group_sums_match_plain_sums(monkeypatch, terms):
    monkeypatch.setattr(decontaminate, "ROWS", 16)
    rng = np.random.default_rng(4)
    table = np.concatenate([rng.integers(0, 50, (40, 3)), np.zeros((1, 3))]).astype(np.float32)
    group, ids = np.sort(rng.integers(0, terms, 900)), rng.integers(0, 40, 900)
    got, want = np.ones((terms, 3), np.float32), np.ones((terms, 3), np.float32)
    np.add.at(want, group, table[ids])
    decontaminate._add_groups(got, table, ids, group)
    assert (got == want).all()
    at = np.arange(0, 900, 7)
    sums = decontaminate._row_sums(table, ids, at, np.diff(np.append(at, 900)), 7)
    assert (sums[:-1] == np.add.reduceat(table[ids], at, axis=0)).all() and not sums[-1].any()


def test_word_hashes_do_not_depend_on_the_place():
    """Bytes are summed in pairs: words of odd and even length at odd and even places hash as they do alone."""
    from edgecube.llm import bytescan

    rng = random.Random(6)
    for _ in range(200):
        t = "".join(rng.choice("aBc9é .,") for _ in range(rng.randint(0, 40)))
        alone = re.findall("[a-z0-9é]+", t.lower())
        start, h = bytescan.Scanner().words(np.frombuffer(t.encode(), np.uint8))
        assert h.tolist() == [int(bytescan.words([w])[0][0]) for w in alone]
        assert start.tolist() == [len(t[: m.start()].encode()) for m in re.finditer("[a-zA-Z0-9é]+", t)]


def test_vectors_cover_all_documents(spark):
    """More short documents than any sample held before: each term of each one has its direction."""
    n = 20_400
    docs = spark.range(n).selectExpr("id as doc_id", "concat('w', id, ' common word') as text")
    idf = decontaminate.term_weights(docs)
    latent = decontaminate.singular_vectors(docs, idf, rank=8)
    h, _ = decontaminate.words([f"w{i}" for i in range(n)])
    at = decontaminate._ids(h, len(latent))
    assert (np.abs(latent[at[idf[at] > 0]]).max(1) > 0).all()


# --- sharding


def test_differencing_beats_greedy():
    rng = np.random.default_rng(1)
    w = rng.integers(1, 10_000, 400)
    sums = np.zeros((400, 8), np.int64)
    sums[:, 0] = w
    total, place = sharding.difference(sums)
    again = np.bincount(place[:, 0], w, 8)
    assert sorted(again.astype(int).tolist()) == sorted(total.tolist())
    greedy = np.zeros(8)
    for x in sorted(w.tolist(), reverse=True):
        greedy[greedy.argmin()] += x
    assert total.max() - total.min() <= greedy.max() - greedy.min()


def test_shards(spark, odd, none, small):
    for df, k in ((odd, 4), (small, 40)):
        rows = sharding.shard_documents(df, k).collect()
        assert len(rows) == df.count()
        for s in {r.shard for r in rows}:
            assert sorted(r.slot for r in rows if r.shard == s) == list(range(sum(r.shard == s for r in rows)))
        crc = {i: zlib.crc32(t.encode()) if t is not None else None for i, t in docs_of(df)}
        assert all(r.text_crc32 == crc[r.doc_id] for r in rows)
        groups = {}
        for r in rows:
            groups.setdefault((r.text_crc32, r.size), set()).add(r.shard)
        assert all(len(v) == 1 for v in groups.values())
    assert sharding.shard_documents(none).count() == 0
    assert set(sharding.shard_pipeline(odd, 4).columns) >= {"doc_id", "text", "slot"}


def test_heavy_groups_are_made_up_for(spark):
    """One group of 2 % of the bytes under a fair share of 2.5 %, and a few more, among more groups than a cell holds."""
    rng = np.random.default_rng(7)
    w = rng.integers(100, 5000, 20_000)
    w[:4] = (w.sum() * np.array([0.02, 0.01, 0.005, 0.001])).astype(int)
    df = spark.createDataFrame(pd.DataFrame({"__t1": np.arange(len(w)), "__t2": np.arange(len(w)) * 7, "weight": w}))
    got = sharding.assign_groups(df, 40).toPandas()
    assert len(got) == len(w)
    size = np.bincount(got["shard"], w[got["__t1"]], 40)
    assert size.max() / size.mean() < 1.001 and size.min() / size.mean() > 0.999


# --- near dedup


def test_near_dedup(spark, odd, none):
    rng = random.Random(4)
    vocab = ["".join(rng.choice("abcdefghij") for _ in range(6)) for _ in range(3000)]
    base = [[rng.choice(vocab) for _ in range(rng.randint(60, 300))] for _ in range(40)]
    rows = [(i, " ".join(w)) for i, w in enumerate(base)]
    for i, w in enumerate(base[:20]):
        near = list(w)
        near[len(w) // 2] = "changed"
        rows.append((100 + i, " ".join(near)))
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    assert sorted(r.doc_id for r in near_dedup.drop_near(df).collect()) == list(range(40))
    kept = near_dedup.drop_near(odd)
    assert kept.columns == odd.columns
    assert kept.where("doc_id = 5").count() == 1
    assert near_dedup.drop_near(none).count() == 0


def test_contiguous_edits_share_a_band():
    """Tails cut or replaced, just over the limit: found at a rate that no row count enters."""
    rng = np.random.default_rng(8)
    bands, met, n = near_dedup.bands_for(0.8), 0, 0
    for k in range(400):
        words = rng.integers(1, 1 << 63, 370, dtype=np.uint64)
        other = words[: int(370 * 0.825)] if k % 2 else np.concatenate([words[:333], rng.integers(1, 1 << 63, 37, dtype=np.uint64)])
        a, b = near_dedup.shingles(words), near_dedup.shingles(other)
        same = len(np.intersect1d(a, b))
        assert same >= 0.8 * (len(a) + len(b) - same)
        met += bool(np.isin(near_dedup.band_keys(a, bands), near_dedup.band_keys(b, bands)).any())
        n += 1
    assert met / n > 0.99
    assert 1 - (1 - 0.8**near_dedup.ROWS) ** bands >= 0.999


def test_near_dedup_is_exact_at_the_limit(spark):
    """Long texts just over and just under a Jaccard similarity of 0.8, decided by their shingles."""
    rng = random.Random(6)
    rows, want = [], set()
    for k in range(60):
        words = [f"w{rng.randint(0, 10**9)}" for _ in range(366)]
        at = rng.choice([0.77, 0.785, 0.815, 0.83])
        a, b = (len(set(zip(*[w[i:] for i in range(5)], strict=False))) for w in (words, words[: int(4 + 362 * at)]))
        rows += [(k, " ".join(words)), (1000 + k, " ".join(words[: int(4 + 362 * at)]))]
        want |= {k} if b >= 0.8 * a else {k, 1000 + k}
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    assert {r.doc_id for r in near_dedup.drop_near(df).collect()} == want


# --- the pipeline


def test_pipeline(spark):
    import corpus_pipeline

    labels = {r.doc_id: r.toxic for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    out = corpus_pipeline.run(spark, SF).collect()
    ids = [r.doc_id for r in out]
    assert len(ids) == len(set(ids)) and len(ids) > 100
    clean = [i for i, t in labels.items() if t == 0]
    assert sum(i in set(ids) for i in clean) > 0.75 * len(clean)
    assert len({r.text for r in out}) == len(out)


HIDDEN = ["__doc", "__row", "__i", "__id", "__k1", "__t1", "__t2", "__d1", "__w", "__part", "__rank", "__root", "shard_before", "slot"]


def test_stages_keep_clashing_columns(spark, odd, none):
    """Odd and empty tables whose extra columns have the names used inside, through all five stages."""
    from edgecube.llm.mixing import toxic_domain

    benchmark = spark.createDataFrame([(1, "one two three four five six seven eight")], "item_id bigint, text string")
    labels = spark.createDataFrame([(i, i % 2, i % 3 % 2) for i in range(15)], "doc_id bigint, quality int, toxic int")
    for docs in (odd, none):
        docs = docs.select("*", *[F.concat(F.lit(f"{c}="), F.coalesce(F.col("text"), F.lit("null"))).alias(c) for c in HIDDEN])
        before = {(r.doc_id, r.text, r["__row"], r["slot"]) for r in docs.collect()}
        kept = [
            near_dedup.drop_near(docs),
            decontaminate.drop_leaks(docs, benchmark),
            mixing.drop_by_rate(docs, labels, toxic_domain()),
            language_id.keep_known(docs, language_id.train(docs)),
        ]
        for out in kept:
            assert out.columns == docs.columns
            assert {(r.doc_id, r.text, r["__row"], r["slot"]) for r in out.collect()} <= before
        assert kept[1].count() == docs.count()  # no leak among them
        out = sharding.shard_pipeline(docs, 4)
        rows = out.collect()
        assert len(rows) == docs.count()
        assert {(r.doc_id, r.text, r["__row"], r["slot_before"]) for r in rows} == before
        assert out.columns[-3:] == ["size", "shard", "slot"] and "shard_before_before" in out.columns


def test_stages_take_texts_in_small_batches(spark, monkeypatch):
    """Long texts reach the Python workers of a stage a few megabytes at a time, and a smaller limit of the session stays."""
    import corpus_pipeline
    import pyarrow as pa

    from edgecube.llm.common import BATCH_BYTES

    docs = spark.range(0, 200, 1, 1).select(F.col("id").alias("doc_id"), F.expr("repeat('abcdefg ', 12500)").alias("text"))
    size = lambda batches: (pa.RecordBatch.from_pydict({"n": [b.nbytes]}) for b in batches)
    monkeypatch.setattr(decontaminate, "drop_leaks", lambda docs, benchmark: docs.mapInArrow(size, "n long"))
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    for before, most in ((None, BATCH_BYTES), ("1m", 1 << 20), ("64m", BATCH_BYTES)):
        if before:
            spark.conf.set(key, before)
        sizes = [r.n for r in dict(corpus_pipeline.STAGES)["decontamination"](spark, docs, SF).collect()]
        spark.conf.unset(key)
        assert sum(sizes) > 200 * 100_000 and max(sizes) < 2 * most


# --- long texts


def test_texts_over_a_block_stay_whole(spark, monkeypatch):
    """Items across the places where a long text was cut are found, words keep their hashes, and a text counts once."""
    from edgecube.llm import bytescan

    def hashes(t):
        return bytescan.words([t])[0].tolist()

    rng = random.Random(12)
    texts = [" ".join(f"w{rng.randint(0, 99)}" for _ in range(300)), "x" * 900 + " y " + "é" * 500, "", None, "x" * 2000]
    want = [hashes(t) for t in texts]
    assert [len(w) for w in want] == [300, 3, 0, 0, 1]
    item = " ".join(f"item{i}" for i in range(20))
    long = [" ".join([*["filler"] * n, item, *["filler"] * 40]) for n in range(90)]
    monkeypatch.setattr(bytescan, "BLOCK", 256)
    assert [hashes(t) for t in texts] == want
    assert [len(first) for _, first in bytescan.blocks(["a" * 600, "b", "c"])] == [1, 2]
    got = plain_searcher([(7, item)]).search(long)
    assert [g[0] for g in got] == list(range(90)) and all(g[3] == 1.0 for g in got)


def test_near_dedup_goes_by_fingerprints(spark):
    """What the SimHash operator links, the stage links too, also where the similarity of five-word shingles is under 0.8."""
    rng = random.Random(21)
    rows = []
    for k in range(300):
        words = [f"w{rng.randint(0, 10**6)}" for _ in range(60)]
        body = words * 1
        other = list(words)
        for j in rng.sample(range(60), 1 + k % 3):
            other[j] = "changed"
        rows += [(2 * k, " ".join(body)), (2 * k + 1, " ".join(other))]
    rows += [(1000, "a b"), (1001, "A  B"), (1002, " "), (1003, "")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    group = {r.doc_id: r.component_id for r in simhash.near_groups(df, near_dedup.PRINT_WIDTH, near_dedup.BITS).collect()}
    sets = {i: set(zip(*[t.split()[j:] for j in range(5)], strict=False)) for i, t in rows}
    unlike = [i for i, c in group.items() if i != c and c == i - 1 and len(sets[i] & sets[c]) < 0.8 * len(sets[i] | sets[c])]
    assert unlike
    kept = {r.doc_id for r in near_dedup.drop_near(df).collect()}
    assert not kept & {i for i, c in group.items() if i != c}
