"""Each operator against a brute-force version on small tables, with nulls, empty and long texts, ties and repeated rows."""

import base64
import hashlib
import math
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
from trajengine import _tokenizer_assets as P
import pytest
import tiktoken
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from trajengine.llm import bpe, fingerprint, mixing, neardup, pii, quality, queries, rules, suffix_dedup, token_counts, toxicity

RANKS = P.path("byte_bpe_50k.tiktoken")
WORD = re.compile(r"[^\x20\x09-\x0D]+")
PASSAGE = " ".join(f"shared{i} passage" for i in range(20))
TEXTS = [
    (1, "The quick brown fox jumps over the lazy dog. " * 12), (2, None), (3, ""), (4, "   \n\t  "), (5, "x" * 30_000),
    (6, "one two three"), (7, "ONE two three"), (8, PASSAGE + " tail of six " + " ".join(map(str, range(80)))), (9, "head of nine " + PASSAGE),
    (10, " ".join(f"word{i}" for i in range(100))), (11, " ".join(f"word{i}" for i in range(100)) + " extra"), (12, " ".join(f"word{i}" for i in range(100))),
    (13, "don't I'LL　naïve é ́ café\x1c\x85 日本語 😀 <|endoftext|> !!! $$$"), (14, "a b " * 400), (15, "line one here\nline one here\nother\n\n"),
    (15, "line one here\nline one here\nother\n\n"),
]


def table(spark, rows=TEXTS, parts=3):
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(parts)
    # Columns whose names the operators use inside.
    return df.withColumns({c: F.lit(7) for c in ("n", "digest", "band", "packed", "head", "spans", "n_tokens", "score", "copies")})


def sample(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


def test_bpe_equals_the_library(spark, sf):
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(RANKS, "rb"))}
    library = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    rows = [(r.doc_id, r.text) for r in sample(spark, sf).collect()] + [(10_000 + i, t) for i, t in TEXTS]
    got = bpe.encode_documents(table(spark, rows), RANKS, P.PATTERN).collect()
    assert len(got) == len(rows)
    texts = dict(rows)
    for r in got:
        want = library.encode_ordinary(texts[r.doc_id] or "")
        assert r.ids == want and r.n_tokens == len(want)
        assert r.ids_sha256 == hashlib.sha256(np.array(want, "<u4").tobytes()).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256((texts[r.doc_id] or "").encode()).hexdigest()
    back = {r.doc_id: r.decoded.decode() for r in bpe.decode_documents(bpe.encode_documents(table(spark), RANKS, P.PATTERN), RANKS, P.PATTERN).collect()}
    assert all(back[i] == (t or "") for i, t in TEXTS)


def test_long_pretoken_merges_like_the_library():
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(RANKS, "rb"))}
    library = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    own = bpe.ByteBpe(RANKS, P.PATTERN)
    for text in ("ab" * 4000 + "aab" * 900, "thethethe" * 1500, "zyxwv" * 2000):
        assert own.encode(text) == library.encode_ordinary(text)


def test_short_pretokens_share_a_queue_like_the_library():
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(RANKS, "rb"))}
    library = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    own, rng = bpe.ByteBpe(RANKS, P.PATTERN), np.random.default_rng(5)
    words = ["".join(rng.choice(list(letters), int(rng.integers(1, 200)))) for letters in ("ab", "aab", "01", "aeiou", "thein", "abcdefghijklmnopqrstuvwxyzéß") for _ in range(60)]
    tokens = [w.encode() for w in words]
    want = [library._core_bpe.encode_single_piece(t) for t in tokens]
    assert [bpe.unpacked(x).tolist() for x in own.merge_short(tokens)] == want
    assert own.merge_long(tokens) == want and own.merge_short([]) == []
    # A table with a symbol that merges further at a lower rank than its own.
    symbols = [bytes([i]) for i in range(256)] + [b"bc", b"abcd", b"ab", b"abc", b"cd", b"aa", b"aaa"]
    odd = bpe.ByteBpe.__new__(bpe.ByteBpe)
    odd.ranks = {s: i for i, s in enumerate(symbols)}
    odd.symbols, odd.longest = symbols, 4
    odd.queue, odd.spans = bpe.RankQueue(len(symbols)), bpe.SpanQueue(len(symbols))
    odd.byte_pairs = np.full(1 << 16, -1, np.int64)
    for s, i in odd.ranks.items():
        if len(s) == 2:
            odd.byte_pairs[s[0] << 8 | s[1]] = i
    odd._pair_table()
    small = tiktoken.Encoding("odd", pat_str=r"\S+|\s+", mergeable_ranks=odd.ranks, special_tokens={})
    tokens = ["".join(rng.choice(list("abcd"), int(rng.integers(1, 30)))).encode() for _ in range(300)]
    want = [small._core_bpe.encode_single_piece(t) for t in tokens]
    assert [bpe.unpacked(x).tolist() for x in odd.merge_short(tokens)] == want and odd.merge_long(tokens) == want


def test_narrow_classes_are_those_of_unicode():
    import regex

    for c in map(chr, range(0x3000)):
        if re.match(f"[{bpe.NARROW}]", c):
            for own, wide in ((bpe.LETTERS, r"\p{L}"), (bpe.NUMBERS, r"\p{N}")):
                assert bool(re.match(f"[{own}]", c)) == bool(regex.match(wide, c))


def test_rank_queue_gives_lowest_rank_and_leftmost_place():
    q = bpe.RankQueue(5000)
    q.open(4100).extend([9, 3])
    q.open(70).append(5)
    assert q.take() == (70, [5]) and q.take() == (4100, [3, 9]) and q.take() is None


@pytest.mark.parametrize("name", ["word_bpe_49k.json", "byte_bpe_50k.json", "piece_bpe_32k.model"])
def test_token_counts_equal_the_library(spark, sf, name):
    rows = [(r.doc_id, r.text) for r in sample(spark, sf).limit(60).collect()] + [(10_000 + i, t) for i, t in TEXTS]
    got = {r.doc_id: (r.n_bytes, r.n_tokens) for r in token_counts.count_tokens(table(spark, rows), P.path(name)).collect()}
    if name.endswith(".json"):
        model = Tokenizer.from_file(P.path(name))
        count = lambda t: len(model.encode(t, add_special_tokens=False).ids)
    else:
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=P.path(name))
        count = lambda t: len(model.encode(t))
    assert got == {i: (len((t or "").encode()), count(t or "")) for i, t in rows}


def test_token_cache_encodes_only_misses(spark, tmp_path):
    path, where = P.path("word_bpe_49k.json"), f"file://{tmp_path}/cache"
    first = token_counts.count_tokens(table(spark), path, where).count()
    stored = spark.read.parquet(where).count()
    again = token_counts.count_tokens(table(spark, [*TEXTS, (99, "a fresh text"), (98, "The  quick brown fox")]), path, where)
    assert first == len(TEXTS) and again.count() == len(TEXTS) + 2
    assert stored == len({re.sub("[ \t\n]+", " ", t or "") for _, t in TEXTS})
    assert spark.read.parquet(where).count() == stored + 2


def jaccard_components(texts, width, percent):
    sets = {}
    for i, t in texts:
        w = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets[i] = {tuple(w[k : k + width]) for k in range(len(w) - width + 1)} if len(w) >= width else ({tuple(w)} if w else set())
    parent = {i: i for i in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(sets)
    for n, a in enumerate(ids):
        for b in ids[n + 1 :]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= percent * (len(sets[a]) + len(sets[b]) - both):
                x, y = sorted((root(a), root(b)))
                parent[y] = x
    return {i: (len(sets[i]), root(i), root(i) == i) for i in ids}


def test_near_duplicates_equal_brute_force(spark, sf):
    chain = [(500 + k, " ".join(f"c{i}" for i in range(5 * k, 5 * k + 90))) for k in range(12)]  # neighbours alike, ends not
    hot = [(700 + k, PASSAGE + " " + " ".join(f"h{k}x{i}" for i in range(6))) for k in range(150)]  # near copies of one text
    rows = [(r.doc_id + 1000, r.text) for r in sample(spark, sf).collect()] + TEXTS + chain + hot
    want = jaccard_components(rows, 4, 80)
    got = neardup.near_duplicates(table(spark, rows), 4, 80).collect()
    assert len(got) == len(rows)
    assert {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in got} == want
    assert any(c != i for i, (_, c, _) in want.items())


def test_template_of_unlinked_documents_makes_no_pairs(spark):
    """600 documents share 60 % of their words, so all meet in bands, but none reaches the threshold; two more do."""
    template = [f"t{i}" for i in range(120)]
    rows = [(i, " ".join([*template, *(f"own{i}x{j}" for j in range(50))])) for i in range(600)]
    rows += [(2000, rows[7][1] + " more words here"), (2001, rows[7][1].replace("t3 ", "changed "))]
    got = {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in neardup.near_duplicates(table(spark, rows, 4), 4, 80).collect()}
    assert got == jaccard_components(rows, 4, 80) and got[2000][1] == got[2001][1] == 7
    sizes = neardup.sketches(table(spark, rows, 4), 4).withColumnRenamed("n_shingles", "n").select("doc_id", "n", "parity")
    pairs = neardup.open_pairs(spark.createDataFrame([(i, i) for i, _ in rows], "doc_id long, part long"), neardup.squeezed(table(spark, rows, 4)), sizes, 4, 80)
    found = {(r.a, r.b) for r in pairs.collect()}
    assert {(7, 2000), (7, 2001), (2000, 2001)} <= found and len(found) < 20


def test_near_duplicates_of_null_ids_and_empty_tables(spark):
    rows = [(None, "some words that are here"), (1, "some words that are here"), (None, None)]
    got = sorted((r.doc_id or 0, r.component_id or 0, r.kept) for r in neardup.near_duplicates(table(spark, rows), 4, 80).collect())
    assert [g[2] for g in got] == [True, True, True] and got[-1][1] == 1
    assert neardup.near_duplicates(table(spark, []), 4, 80).count() == 0
    assert neardup.keep_one(table(spark, rows)).columns == table(spark, rows).columns


def test_estimate_is_near_the_truth():
    errors = []
    for k in range(30):
        a = neardup.shingle_set(" ".join(f"{k}a{i}" for i in range(800)).encode(), 4)
        b = neardup.shingle_set(" ".join(f"{k}a{i}" for i in range(60, 860)).encode(), 4)
        truth = len(np.intersect1d(a, b)) / len(np.union1d(a, b))
        errors.append(neardup.estimate(neardup.registers(a), neardup.registers(b))[0] - truth)
    assert abs(np.mean(errors)) < 0.03 and np.std(errors) < 0.06


def test_components_of_long_chains(spark):
    pairs = [(i, i + 1) for i in range(200)] + [(1000, 1000 + i) for i in range(1, 300)]
    got = {r.node: r.component for r in neardup.components(spark.createDataFrame(pairs, "a long, b long")).collect()}
    assert all(got[i] == 0 for i in range(201)) and all(got[1000 + i] == 1000 for i in range(300))


def repeats(texts, length):
    seen, out = set(), {}
    for i, t in sorted(texts, key=lambda x: x[0]):
        raw = (t or "").encode()
        gone = bytearray(len(raw))
        for p in range(len(raw) - length + 1):
            s = raw[p : p + length]
            if s in seen:
                gone[p : p + length] = b"\1" * length
            seen.add(s)
        kept = bytes(x for x, g in zip(raw, gone, strict=True) if not g)
        out[i] = (len(raw), sum(gone), len(re.findall(b"\1+", bytes(gone))), hashlib.sha256(kept).hexdigest())
    return out


def test_suffix_dedup_equals_brute_force(spark, sf):
    rows = [(r.doc_id + 1000, r.text) for r in sample(spark, sf).limit(120).collect()] + [t for t in TEXTS[:-1] if t[0] != 5] + [(5, "x" * 1500), (50, "y" * 250 + PASSAGE[13:200] + "x" * 120), (51, PASSAGE)]
    want = repeats(rows, 100)
    got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in suffix_dedup.digests(suffix_dedup.remove_repeats(table(spark, rows), 100)).collect()}
    assert got == want and sum(w[1] for w in want.values()) > 0
    assert suffix_dedup.remove_repeats(table(spark, [])).count() == 0


def test_suffix_dedup_of_texts_in_many_pieces(spark, monkeypatch):
    monkeypatch.setattr(suffix_dedup, "PIECE", 256)
    raw = np.frombuffer(("abcdefghij" * 30 + PASSAGE + "z" * 300 + PASSAGE).encode(), np.uint8)
    whole = {}
    bucket, part, first, last = suffix_dedup.suffixes(raw, 100)
    covered = np.zeros(len(raw) - 99, bool)
    for a, b in zip(first, last, strict=True):
        covered[a : b + 1] = True
    assert covered.all() and whole == {}


def test_statistics_equal_brute_force(spark, sf):
    rows = [(r.doc_id + 1000, r.text) for r in sample(spark, sf).collect()] + TEXTS

    def want(t):
        t = t or ""
        w = WORD.findall(t)
        windows = [tuple(w[i : i + 3]) for i in range(len(w) - 2)]
        n, covered = Counter(windows), set()
        for i, x in enumerate(windows):
            if n[x] > 1:
                covered |= {i, i + 1, i + 2}
        lines = [x for x in t.split("\n") if WORD.search(x)]
        return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), len(covered)

    got = rules.statistics(table(spark, rows).select("doc_id", "text"))
    texts = dict(rows)
    assert all((r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == want(texts[r.doc_id]) for r in got.collect())


def test_rules_keep_good_and_drop_bad(spark):
    docs, labels = spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    learned = rules.learn(docs, labels)
    assert learned.rules and all(1 <= len(r) <= 4 for r in learned.rules)
    judged = rules.judge(docs, learned).join(labels, "doc_id").where(queries.held_out(F.col("doc_id"))).select("quality", "kept", "base_failed").collect()
    good = [r.kept for r in judged if r.quality == 1 and not r.base_failed]
    bad = [r.kept for r in judged if r.quality == 0]
    assert sum(good) >= 0.95 * len(good) and sum(bad) <= 0.6 * len(bad)


def test_rules_cover_by_hand():
    cells = [((0,), 10, 0), ((1,), 1, 9), ((2,), 0, 12)]
    assert rules.cover(cells, cells, 1, 0.8) == [[(0, True, 1)], [(0, True, 0)]]
    assert rules.cover([((0,), 5, 0)], [((0,), 5, 0)], 1, 0.8) == []


def auc(labels, scores):
    pairs = sorted(zip(scores, labels, strict=True))
    ranks, i = defaultdict(float), 0
    while i < len(pairs):
        j = i
        while j < len(pairs) and pairs[j][0] == pairs[i][0]:
            j += 1
        ranks[pairs[i][0]] = (i + j + 1) / 2
        i = j
    pos = [ranks[s] for s, y in pairs if y]
    return (sum(pos) - len(pos) * (len(pos) + 1) / 2) / (len(pos) * (len(pairs) - len(pos)))


@pytest.mark.parametrize("query, label, least", [("op4_toxicity", "toxic", 0.9), ("op6_quality", "quality", 0.9)])
def test_held_out_accuracy(spark, query, label, least):
    d = "/root/testdata/sf0.1"
    rows = queries.QUERIES[query](spark, d).join(spark.read.parquet(f"{d}/labels.parquet"), "doc_id").where("held_out").collect()
    assert all(0 <= r.score <= 1 for r in rows)
    assert auc([r[label] for r in rows], [r.score for r in rows]) >= least


def test_pairs_of_terms_count_for_more_than_their_sum():
    rng = np.random.default_rng(1)
    rows, labels = [], []
    for _ in range(1500):
        a, b = rng.integers(0, 2, 2)
        rows.append(np.array(sorted([i for i, on in ((3, a), (5, b)) if on] + [int(rng.integers(10, 60))]), np.int32))
        labels.append(int(a and b))
    m = toxicity.FactorizationMachine(64, 4).fit(rows, labels, epochs=30)
    assert m.score(np.array([3, 5])) > 0.5 > max(m.score(np.array([3])), m.score(np.array([5])))
    # One label only: a constant score.
    assert toxicity.FactorizationMachine(64).fit(rows[:3], [0, 0, 0]).score(rows[0]) < 0.5


def test_pairs_without_a_margin_are_learned():
    """Toxic where exactly one of two terms is present: neither has an odds ratio of its own."""
    rng = np.random.default_rng(2)

    def made(n):
        rows, labels = [], []
        for _ in range(n):
            a, b = rng.integers(0, 2, 2)
            rows.append(np.array(sorted({i for i, on in ((3, a), (5, b)) if on} | set(rng.integers(10, 60, 3).tolist())), np.int32))
            labels.append(int(a != b))
        return rows, labels

    rows, labels = made(2000)
    m = toxicity.FactorizationMachine(64, 4).fit(rows, labels, epochs=30)
    rows, labels = made(500)
    assert np.mean([(m.score(r) >= 0.5) == y for r, y in zip(rows, labels, strict=True)]) > 0.9


def test_scores_of_odd_texts(spark):
    model = toxicity.FactorizationMachine()
    assert {r.score for r in toxicity.score_documents(table(spark), model).collect()} == {0.5}
    assert toxicity.keep_clean(table(spark), model).count() == 0
    fitted = quality.CompressionClassifier().fit(["good text here"] * 3, [1, 1, 1])
    assert {round(r.score, 3) for r in quality.score_documents(table(spark), fitted).collect()} == {0.8}


def test_fingerprints(spark, sf):
    rows = [(r.doc_id + 1000, r.text) for r in sample(spark, sf).collect()] + TEXTS[:-1]
    texts = {i: t or "" for i, t in rows}
    order = sorted(texts, reverse=True)
    got = {r.doc_id: r for r in fingerprint.compare_with_next(table(spark, rows, 5)).collect()}
    assert sorted(got) == sorted(texts)
    for a, b in zip(order, order[1:] + order[:1], strict=True):
        half = len(texts[a]) // 2
        changed = texts[a][: len(texts[a]) - half] + texts[b][:half]
        r = got[a]
        assert r.n_chars == len(texts[a]) and r.edited_sha256 == hashlib.sha256(changed.encode()).hexdigest()
        assert r.fingerprint == fingerprint.fingerprint(texts[a]) and r.edited_fingerprint == fingerprint.fingerprint(changed)
        assert r.near_next == fingerprint.likeness(fingerprint.fingerprint(texts[a]), fingerprint.fingerprint(texts[b])) and 0 <= r.near_edited <= 1
    long = [r for r in got.values() if r.n_chars > 1000]
    assert np.mean([r.near_edited for r in long]) > np.mean([r.near_next for r in long]) + 0.1
    assert fingerprint.compare_with_next(table(spark, [])).count() == 0
    assert fingerprint.compare_with_next(table(spark, [(4, "only")])).first().near_next == 1.0


def luhn(digits):
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) * (1 + i % 2)
        total += d - 9 if d > 9 else d
    return total % 10 == 0


def test_pseudonyms(spark):
    values = "card 4539578763621486, ssn 123-45-6789, ip 10.20.30.40, born 1985-03-12 or 12/03/1985, phone +1 (555) 123-4567, mail anna.b7@mail.example.com, iban DE89 3704 0044 0532 0130 00"
    plain = "not a card 1234567890123456, not an ip 10.20.30.400, not a date 2023-13-45, version 1.2.3, 42 things"
    rows = [(1, values), (2, values + " again 4539578763621486"), (3, plain), (4, None), (5, "")]
    got = {r.doc_id: r for r in pii.pseudonymise(spark.createDataFrame(rows, "doc_id long, text string"), "k", count_col="changed").collect()}
    a, b = got[1].text, got[2].text
    assert b == a + " again " + re.search(r"\d{16}", a)[0] and got[1].changed == 8 and got[2].changed == 9
    assert got[3].text == plain and got[4].text is None and got[5].text == ""
    for old in ("4539578763621486", "123-45-6789", "10.20.30.40", "1985-03-12", "12/03/1985", "123-4567", "anna.b7", "0532 0130"):
        assert old not in a
    assert luhn(re.search(r"card (\d{16})", a)[1]) and re.search(r"ssn \d{3}-\d{2}-\d{4}, ip 10\.\d+\.\d+\.\d+, born", a) and re.search(r"phone \+1 \(555\) \d{3}-\d{4}, mail [a-z]{4}\.[a-z]\d@mail\.example\.com", a)
    y, m, d = re.search(r"born (\d{4})-(\d\d)-(\d\d)", a).groups()
    assert f"{d}/{m}/{y}" in a  # one date in two formats stays one date
    iban = re.search(r"iban ([A-Z0-9 ]+)", a)[1].replace(" ", "")
    assert int("".join(str(int(c, 36)) for c in iban[4:] + iban[:4])) % 97 == 1
    other = pii.pseudonymise(spark.createDataFrame(rows[:1], "doc_id long, text string"), "another").first().text
    assert other != a


def test_pseudonyms_of_other_formats(spark):
    """IBANs with letters, dates in m/d/y and before 1904, case and short addresses; rows with clashing names."""
    rows = [(1, "iban FR14 2004 1010 0505 0001 3M02 606 and MT84MALT011000012345MTLCAST001S."), (2, "met 03/25/1990, born 1899-01-02, 2210-05-06 or 31.12.1750"), (3, "to Anna.Bell@Example.org and anna.bell@Example.org, a@b.de"), (4, "x" * 200_000 + " 10.20.30.40"), (5, None), (6, "")]
    df = spark.createDataFrame([*rows, rows[1]], "doc_id long, text string").withColumns({c: F.lit(7) for c in ("n", "found", "new", "copies")})
    out = pii.pseudonymise(df, "k", count_col="changed").collect()
    got = {r.doc_id: r for r in out}
    assert len(out) == 7 and len({r.text for r in out if r.doc_id == 2}) == 1 and all(r.n == 7 for r in out)
    assert {i: got[i].changed for i in range(1, 7)} == {1: 2, 2: 4, 3: 3, 4: 1, 5: 0, 6: 0} and got[5].text is None
    for text, old in ((got[1].text, rows[0][1]), (got[2].text, rows[1][1])):
        assert re.sub(r"\d", "#", text) == re.sub(r"\d", "#", old)
    for iban in (x.replace(" ", "").rstrip(".") for x in re.findall(r"FR[\w ]+606|FR[\d\w ]+(?= and)|MT\w+", got[1].text)):
        assert int("".join(str(int(c, 36)) for c in iban[4:] + iban[:4])) % 97 == 1
    month, day, year = map(int, re.search(r"met (\d\d)/(\d\d)/(\d{4})", got[2].text).groups())
    assert month <= 12 < day and 1904 <= year <= 2095
    assert "1899" not in got[2].text and "2210-05-06" not in got[2].text and "31.12.1750" not in got[2].text
    upper, lower, short = re.findall(r"\S+@\S+?(?=[ ,]|$)", got[3].text)
    assert upper.lower() == lower.lower() and upper[0].isupper() and lower != "anna.bell@Example.org" and short != "a@b.de"
    assert got[4].text.startswith("x" * 200_000 + " 10.") and pii.pseudonymise(df.limit(0), "k").count() == 0


def test_dates_and_addresses_are_permuted(spark):
    days = spark.sql("SELECT date_format(d, 'yyyy-MM-dd') AS d FROM (SELECT explode(sequence(DATE'1890-01-01', DATE'1912-12-31')) AS d)")
    got = [r.v for r in days.select(pii.pseudonym(F.col("d"), "k").alias("v")).collect()]
    assert len(set(got)) == len(got) and all(re.fullmatch(r"\d{4}-\d\d-\d\d", x) for x in got)
    american = spark.sql("SELECT date_format(d, 'MM/dd/yyyy') AS d FROM (SELECT explode(sequence(DATE'1990-01-01', DATE'1995-12-31')) AS d) WHERE day(d) > 12")
    got = [r.v for r in american.select(pii.pseudonym(F.col("d"), "k").alias("v")).collect()]
    assert len(set(got)) == len(got) and all(int(x[:2]) <= 12 < int(x[3:5]) for x in got)
    pairs = spark.createDataFrame([(f"{a}{b}{n}@x.org",) for a in "abcdefghijklmnopqrstuvwxyz" for b in "abcdefghijklmnopqrstuvwxyz" for n in range(3)], "d string")
    got = [r.v for r in pairs.select(pii.pseudonym(F.col("d"), "k").alias("v")).collect()]
    assert len(set(got)) == len(got) and all(re.fullmatch(r"[a-z]{2}\d@x\.org", x) for x in got)


def test_feistel_is_a_permutation(spark):
    n, m = 37, 11
    df = spark.range(n * m).select(pii.feistel(F.col("id"), n, m, pii._keys("k", "t")).alias("v"))
    assert sorted(r.v for r in df.collect()) == list(range(n * m))


def test_rates_meet_the_targets(spark):
    rng = np.random.default_rng(3)
    rows = []
    for i in range(400):
        p = rng.dirichlet([0.4, 0.4, 0.4])
        rows.append((i, int(rng.integers(1, 500)), *map(float, p)))
    rows.append((400, 0, 1.0, 0.0, 0.0))
    df = spark.createDataFrame(rows, "doc_id long, n_tokens long, p_good double, p_poor double, p_toxic double")
    targets = {"good": 0.7, "poor": 0.25, "toxic": 0.05}
    g, residual = mixing.fit_rates(df.cache(), targets)
    got = df.withColumn("rate", mixing.rate_column(g)).collect()
    n = np.array([r.n_tokens for r in got], float)
    p = np.array([[r.p_good, r.p_poor, r.p_toxic] for r in got])
    rate = np.array([r.rate for r in got])
    assert (rate >= 0).all() and max(map(abs, residual.values())) < 1e-4
    assert np.allclose((rate * n) @ p / n.sum(), [0.7, 0.25, 0.05], atol=2e-3)
    # Plain projected gradient, without the scaling, in numpy.
    h = np.zeros(3)
    for _ in range(20_000):
        r = np.maximum(0, 1 - p @ h)
        h += (0.5 / n.sum()) * ((r * n) @ p - n.sum() * np.array([0.7, 0.25, 0.05]))
    assert np.allclose(r, rate, atol=1e-3)
    # With a least rate for the good ones and a most for all.
    g, residual = mixing.fit_rates(df, {"good": 0.7, "poor": 0.3}, 0.55, most=2.0, keep=0.9)
    got = df.withColumn("rate", mixing.rate_column(g, 2.0, 0.9)).collect()
    assert max(map(abs, residual.values())) < 1e-4 and all((r.rate >= 1 or r.p_good < 0.9) and r.rate <= 2 for r in got)


def test_posteriors_and_rows_by_rate(spark, sf):
    docs, labels = spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    rates = mixing.document_rates(docs, labels)
    rows = rates.join(labels, "doc_id").collect()
    assert all(abs(r.p_good + r.p_poor + r.p_toxic - 1) < 1e-6 for r in rows)
    assert auc([r.quality for r in rows if not r.toxic], [r.p_good for r in rows if not r.toxic]) > 0.85
    # Calibrated: expected shares of documents are near those of the labels.
    for domain, share in (("good", np.mean([r.quality and not r.toxic for r in rows])), ("toxic", np.mean([r.toxic for r in rows]))):
        assert abs(np.mean([r[f"p_{domain}"] for r in rows]) - share) < 0.08
    odd = mixing.document_rates(table(spark), labels, labelled=docs)
    assert odd.count() == len(TEXTS) and odd.where("n_tokens = 0").count() == 3
    assert mixing.document_rates(docs.limit(0), labels.limit(0)).count() == 0
    fixed = table(spark).select("doc_id", "text").dropDuplicates(["doc_id"])
    two = mixing.apply_rates(fixed, fixed.select("doc_id", F.lit(2.0).alias("rate")))
    assert two.count() == 2 * fixed.count() and mixing.apply_rates(fixed, fixed.select("doc_id", F.lit(0.0).alias("rate"))).count() == 0
    some = mixing.apply_rates(docs.select("doc_id", "text"), docs.select("doc_id", F.lit(0.5).alias("rate"))).count()
    assert 400 < some < 600 and math.isfinite(some) and zlib.crc32(b"1") >= 0
