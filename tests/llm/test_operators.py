"""Each operator against brute force on awkward rows: nulls, empty and long texts, ties, repeats, clashing names."""

import hashlib
import math
import random
import re
import zlib
from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import Row
from pyspark.sql import functions as F

from spanwatch.llm import ann, bbpe, binout, langid, mixing, pii, simhash, topk, toxicity, wordpiece

SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint, fp string, key string, row string, n int"


def docs_of(spark, rows):
    """Rows (doc_id, text, lang, source) with further columns whose names the operators use inside."""
    return spark.createDataFrame([(*r, len(r[1] or ""), "x", "y", "z", 1) for r in rows], SCHEMA)


AWKWARD = [
    (1, "The quick brown fox jumps over the lazy dog near the river bank today", "en", "a"),
    (2, None, None, None),
    (3, "", "en", "b"),
    (4, "   \t\n ", None, "a"),
    (5, "word", "en", "b"),
    (6, "The quick brown fox jumps over the lazy dog near the river bank today", "en", None),
    (6, "The quick brown fox jumps over the lazy dog near the river bank today", "en", None),
    (None, "no id here é ü 漢字 \U0001f600 0123 --- !!!", "en", "c"),
    (7, "x" * 200_000, "en", "c"),
    (8, "mail bob@mail.example.com or 10.0.0.1 or 4111 1111 1111 1111 or +1 (555) 123-4567.", "en", "c"),
    (9, "des mots français répétés " * 3_000, "fr", "d"),
    (-3, "negative id, 12345 and <|endoftext|> \x00     end", "en", "d"),
]


@pytest.fixture(scope="module")
def awkward(spark):
    return docs_of(spark, AWKWARD).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


# 3: SimHash.
def brute_fingerprint(text, k=4):
    low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    w = re.findall(r"[^\x20\x09-\x0D]+", low)
    shingles = [" ".join(w[i : i + k]) for i in range(len(w) - k + 1)] or ([" ".join(w)] if w else [])
    import xxhash

    h = [xxhash.xxh64(s.encode(), seed=42).intdigest() for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def brute_components(pairs, radius=4):
    """doc_id -> least id reachable; pairs (id, fingerprint)."""
    root = list(range(len(pairs)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(pairs)):
        for j in range(i):
            if (pairs[i][1] ^ pairs[j][1]).bit_count() <= radius:
                root[max(find(i), find(j))] = min(find(i), find(j))
    least = {}
    for i, (d, _) in enumerate(pairs):
        if d is not None:
            least[find(i)] = min(d, least.get(find(i), d))
    return [(d, f"{f:016x}", least.get(find(i))) for i, (d, f) in enumerate(pairs)]


@pytest.mark.parametrize("radius,parts,count", [(4, 1, 31), (9, 2, 62), (14, 3, 93)])
def test_masks_cover_every_pair_within_the_radius(radius, parts, count):
    rng = random.Random(1)
    for family in (0, 1):
        masks = [m & (2**64 - 1) for m in simhash.covering_masks(radius, family, parts)]
        assert len(masks) == count == len(set(masks))
        for _ in range(3_000):
            d = sum(1 << b for b in rng.sample(range(64), radius))
            assert any(m & d == 0 for m in masks)


def test_simhash_equals_brute_force(spark, awkward, empty):
    want = brute_components([(r[0], brute_fingerprint(r[1])) for r in AWKWARD])
    got = [tuple(r) for r in simhash.near_duplicates(awkward).select("doc_id", "fingerprint", "component_id").collect()]
    assert sorted(got, key=str) == sorted(want, key=str)
    assert simhash.near_duplicates(empty).count() == 0


def test_links_through_split_buckets_and_chains(spark):
    rng = random.Random(2)
    fps = {rng.getrandbits(64) for _ in range(300)}
    start = rng.getrandbits(64)
    for _ in range(120):  # a chain whose ends are far apart
        start ^= sum(1 << b for b in rng.sample(range(64), 4))
        fps.add(start)
    near = rng.getrandbits(64)
    fps |= {near ^ (1 << a) ^ (1 << b) for a in range(20) for b in range(a)}  # a dense group
    pairs = [(i, f) for i, f in enumerate(sorted(fps))]
    signed = [(i, f - (1 << 64) if f >> 63 else f) for i, f in pairs]
    df = spark.createDataFrame(signed, "doc_id bigint, fp bigint")
    for split_over in (4, 512):
        named = {r.fp & (2**64 - 1): r.component_id for r in simhash._component_of(df, 4, split_over).collect()}
        assert [named[f] for _, f in pairs] == [c for _, _, c in brute_components(pairs)]


def jaccard(x, y, k=5):
    def shingles(t):
        w = (t or "").lower().split()
        return {" ".join(w[i : i + k]) for i in range(max(1, len(w) - k + 1))}

    return len(shingles(x) & shingles(y)) / len(shingles(x) | shingles(y))


def test_one_document_of_a_group_stays(spark, awkward, empty):
    out = simhash.keep_one(awkward)
    got = sorted((r.doc_id for r in out.collect()), key=str)
    assert out.columns == awkward.columns
    assert got.count(6) == 0 and got.count(1) == 1 and got.count(2) == 1 and 3 not in got and 4 not in got
    assert got == sorted((c for c in {c for _, _, c in brute_components([(r[0], brute_fingerprint(r[1])) for r in AWKWARD])}), key=str)
    assert simhash.keep_one(empty).count() == 0


def test_near_copies_go_and_others_stay(spark):
    rng = random.Random(14)
    words = [f"w{i}" for i in range(3_000)]
    rows, source = [], {}
    for i in range(60):
        base = rng.choices(words, k=400)
        rows.append((i, " ".join(base), "en", "a"))
        for j, edits in enumerate((0, 1, 3, 5, 60)):
            t = list(base)
            for at in rng.sample(range(400), edits):
                t[at] = rng.choice(words)
            rows.append((1_000 + 10 * i + j, " ".join(t), "en", "b"))
            source[1_000 + 10 * i + j] = i
    text = {r[0]: r[1] for r in rows}
    kept = {r.doc_id for r in simhash.keep_one(docs_of(spark, rows), shingle=5).collect()}
    assert kept == {r.doc_id for r in simhash.keep_one(docs_of(spark, rows[::-1]).repartition(3), shingle=5).collect()}
    assert set(range(60)) <= kept
    near = [d for d, s in source.items() if jaccard(text[d], text[s]) >= 0.9]
    far = [d for d, s in source.items() if jaccard(text[d], text[s]) < 0.6]
    assert len(far) == 60 and set(far) <= kept
    assert len(near) >= 180 and sum(d in kept for d in near) <= 0.05 * len(near)


def test_wide_links_equal_brute_force(spark):
    rng = random.Random(15)
    fps = set()
    for _ in range(80):
        f = rng.getrandbits(64)
        fps.add(f)
        for _ in range(4):
            f ^= sum(1 << b for b in rng.sample(range(64), rng.randint(1, 11)))
            fps.add(f)
    fps = sorted(fps)
    df = spark.createDataFrame([(f - (1 << 64) if f >> 63 else f,) for f in fps], "fp bigint")
    for split_over in (3, 512):
        found = [(r.a & (2**64 - 1), r.b & (2**64 - 1)) for r in simhash.links(df, 5, split_over, tiers=(3,)).collect()]
        for radius in (3, 5):
            root = {f: f for f in fps}

            def find(x):
                while root[x] != x:
                    x = root[x]
                return x

            for a, b in found:
                if (a ^ b).bit_count() <= radius:
                    root[max(find(a), find(b))] = min(find(a), find(b))
            assert all((a ^ b).bit_count() <= 5 for a, b in found)
            assert [find(f) for f in fps] == [fps[c] for _, _, c in brute_components(list(enumerate(fps)), radius)]


def root_sets(rows):
    found = {}
    for r in rows:
        found.setdefault(r.root, set()).add(r.first.doc_id)
    return sorted(map(sorted, found.values()))


def brute_word_fingerprint(t):
    import xxhash

    h = [xxhash.xxh64(w.encode(), seed=42).intdigest() for w in {x.lower() for x in (t or "").split()}]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def brute_groups(texts, k=5, similarity=0.8, meets=None):
    """Groups over all pairs that are similar enough and meet."""
    fps = [brute_word_fingerprint(t) for t in texts]
    masks = [m & (2**64 - 1) for m in simhash.covering_masks(simhash.COVER)]
    meets = meets or (lambda d: d.bit_count() <= simhash.WIDE and any(d & m == 0 for m in masks))
    sets = [{tuple(w[i : i + k]) for i in range(max(1, len(w) - k + 1))} for w in (t.lower().split() for t in texts)]
    root = list(range(len(texts)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(texts)):
        for j in range(i):
            if meets(fps[i] ^ fps[j]) and len(sets[i] & sets[j]) >= similarity * len(sets[i] | sets[j]):
                root[find(i)] = find(j)
    found = {}
    for i in range(len(texts)):
        found.setdefault(find(i), set()).add(i)
    return sorted(map(sorted, found.values()))


def test_hundreds_of_variants_of_one_template_equal_brute_force(spark):
    rng = random.Random(21)
    words = [f"w{i}" for i in range(500)]
    base = rng.choices(words, k=120)
    texts = []
    for _ in range(350):
        t = list(base)
        for at in rng.sample(range(120), rng.randint(1, 7)):
            t[at] = rng.choice(words)
        texts.append(" ".join(t))
    assert len(set(texts)) == 350
    docs = docs_of(spark, [(i, t, "en", "a") for i, t in enumerate(texts)])
    widest = brute_groups(texts)
    assert 1 < len(widest) < 350
    assert root_sets(simhash.groups(docs, 5, 0.8).collect()) == widest
    # Split buckets keep all links within the covered radius, and make none that isn't one.
    inside = lambda fine, coarse: all(any(set(g) <= set(c) for c in coarse) for g in fine)
    got = root_sets(simhash.groups(docs, 5, 0.8, split_over=16).collect())
    assert inside(got, widest) and inside(brute_groups(texts, meets=lambda d: d.bit_count() <= simhash.COVER), got)


def test_long_variants_compared_by_samples_equal_brute_force(spark):
    rng = random.Random(23)
    words = [f"w{i}" for i in range(4_000)]
    base = rng.choices(words, k=3 * simhash.SKETCH)
    texts = []
    for i in range(40):
        t = base[: simhash.SKETCH + 5] if i % 8 == 7 else list(base)
        for at in rng.sample(range(len(t)), rng.randint(1, len(t) // 18)):
            t[at] = rng.choice(words)
        texts.append(" ".join(t))
    docs = docs_of(spark, [(i, t, "en", "a") for i, t in enumerate(texts)])
    widest = brute_groups(texts)
    assert 1 < len(widest) < 40
    assert root_sets(simhash.groups(docs, 5, 0.8).collect()) == widest


def test_near_copies_are_near_by_their_words():
    rng = random.Random(22)
    words = [f"w{i}" for i in range(3_000)]
    masks = [m & (2**64 - 1) for m in simhash.covering_masks(simhash.COVER)]
    met = []
    for _ in range(300):
        base = rng.choices(words, k=rng.randint(60, 500))
        t = list(base)
        for at in rng.sample(range(len(base)), max(1, len(base) // 60)):
            t[at] = rng.choice(words)
        a, b = " ".join(base), " ".join(t)
        assert simhash.word_fingerprint(a.upper().encode()) == brute_word_fingerprint(a)
        if jaccard(a, b) >= 0.8:
            d = brute_word_fingerprint(a) ^ brute_word_fingerprint(b)
            met.append(any(d & m == 0 for m in masks))
    assert len(met) > 200 and np.mean(met) > 0.93


def test_close_fingerprints_alone_make_no_duplicates(spark):
    line = "one line that is said over and over again by all of them "
    texts = [line * 200 + " ".join(f"{x}{i}" for i in range(20)) for x in "ab"]
    texts += ["  " + texts[0].upper()]
    a, b = (brute_fingerprint(t, 5) for t in texts[:2])
    assert (a ^ b).bit_count() <= 4 and jaccard(texts[0], texts[1]) < 0.8
    got = simhash.groups(docs_of(spark, [(i, t, "en", "a") for i, t in enumerate(texts)]), 5, 0.8).collect()
    assert root_sets(got) == [[0], [1]]


# 1: personal data.
EMAIL, IP, CARD, PHONE = r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", r"[0-9]([\x20-]?[0-9])+", r"\+[0-9][\x20().0-9-]+[0-9]"


def brute_spans(t):
    t, out = t or "", []
    digits = lambda m: re.sub("[^0-9]", "", m[0])

    def luhn(s):
        return sum(d if i % 2 == 0 else (2 * d - 9 if d > 4 else 2 * d) for i, d in enumerate(map(int, s[::-1]))) % 10 == 0

    out += [(m.start(), 0, m.end()) for m in re.finditer(EMAIL, t)]
    out += [(m.start(), 1, m.end()) for m in re.finditer(IP, t) if all(int(p) <= 255 for p in m[0].split("."))]
    out += [(m.start(), 2, m.end()) for m in re.finditer(CARD, t) if 14 <= len(digits(m)) <= 19 and luhn(digits(m))]
    out += [(m.start(), 3, m.end()) for m in re.finditer(PHONE, t) if 10 <= len(digits(m)) <= 15]
    return sorted(out)


def test_base_spans_equal_the_patterns():
    rng = random.Random(3)
    for alphabet in ("a.@-1_+ 2(4%", "0123456789 -+().", "ab@.-"):
        for _ in range(20_000):
            t = "".join(rng.choices(alphabet, k=rng.randint(1, 40)))
            assert pii.base_spans(t) == brute_spans(t), t


def test_extract_on_awkward_rows(spark, awkward, empty):
    got = sorted((tuple(r) for r in pii.extract(awkward).collect()), key=str)
    want = []
    for d, t, *_ in AWKWARD:
        s = brute_spans(t)
        name = ",".join(f"{pii.KINDS[k]}:{a}:{b}" for a, k, b in s)
        want.append((d, *(sum(x[1] == k for x in s) for k in range(4)), hashlib.sha256(name.encode()).hexdigest(), name))
    assert got == sorted(want, key=str)
    assert pii.extract(empty).count() == 0


def test_patterns_find_unseen_identifiers_and_leave_the_rest(spark):
    rows = [(i, f"Hello all. contact mail: user{i}@site{i}.example.com now please", "en", "a") for i in range(6)]
    rows += [(100, "Hello all. contact mail: carol@localhost now please", "en", "a"), (101, "reach me as carol@localhost some day", "en", "b"), (102, "a tweet at someone@home for nothing", "en", "b")]
    got = {r.doc_id: r.spans for r in pii.extract(docs_of(spark, rows)).collect()}
    assert got[100] == "email:25:40" and got[101] == "email:12:27" and got[102] == ""
    assert all(got[i].startswith("email:25:") for i in range(6))
    clean = {r.doc_id: r.text for r in pii.redact(docs_of(spark, rows)).collect()}
    assert clean[100] == "Hello all. contact mail: [EMAIL] now please" and clean[102] == rows[-1][1]


def test_secrets_are_discovered_where_keys_are_given(spark):
    key = lambda i: hashlib.sha1(str(i).encode()).hexdigest()
    rows = [(i, f'some words token = "{key(i)}" more words', "en", "a") for i in range(5)]
    rows += [(10, 'other words TOKEN = "' + key(10).upper() + '" end', "en", "a"), (11, 'x token = "Zq81_kLm0pQ7rT55vWx" y', "en", "a"), (12, "a commit " + key(12) + " of code", "en", "a"), (13, "see key Zq81_kLm0pQ7rT55vWx again", "en", "a"), (14, "a long-winded-word-number-9 is no secret", "en", "a")]
    got = {r.doc_id: r for r in pii.extract(docs_of(spark, rows)).collect()}
    assert all(got[i].spans == "secret:20:60" for i in range(5)) and got[10].spans == "secret:21:61" and got[11].spans == "secret:11:30"
    assert got[13].spans == "secret:8:27" and got[12].spans == got[14].spans == ""
    none = hashlib.sha256(b"").hexdigest()
    assert all(r.base_sha256 == none and r.n_email == r.n_ip == r.n_card == r.n_phone == 0 for r in got.values())
    many = rows + [(100 + i, f'the token = "plain{i}" again', "en", "a") for i in range(40)]
    assert all(r.spans == "" for r in pii.extract(docs_of(spark, many)).collect())


def test_rounds_equal_a_plain_graph(spark):
    rng = random.Random(31)
    edges = {(f"p{rng.randrange(12)}", rng.randrange(2), f"i{rng.randrange(40)}") for _ in range(220)}
    seeds = {(k, i) for _, k, i in edges if rng.random() < 0.4}
    room = {p: sum(q == p for q, _, _ in edges) + rng.randrange(4) for p, _, _ in edges}
    df = spark.createDataFrame([(p, k, i, (k, i) in seeds, room[p]) for p, k, i in sorted(edges)], "pattern string, k int, instance string, seed boolean, room bigint")
    for rounds in (1, 2, 5):
        score = {(k, i): float((k, i) in seeds) for _, k, i in edges}
        best: dict = {}
        for _ in range(rounds):
            worth: dict = {}
            for p, k, i in edges:
                worth[p, k] = worth.get((p, k), 0.0) + score[k, i] / room[p]
            wrong, best = {}, {}
            for p, k, i in edges:
                wrong[k, i] = wrong.get((k, i), 1.0) * (1 - min(worth[p, k], 1 - 1e-9))
                best[k, i] = max(best.get((k, i), 0.0), worth[p, k])
            score = {x: 1.0 if x in seeds else 1 - wrong[x] for x in score}
        got = {(r.k, r.instance): r for r in pii.scored(df, rounds).collect()}
        assert got.keys() == score.keys()
        assert all(math.isclose(r.score, score[x], abs_tol=1e-9) and math.isclose(r.best, best[x], abs_tol=1e-9) and r.seed == (x in seeds) for x, r in got.items())


def test_places_equal_a_plain_count():
    rng = random.Random(32)
    texts = ["".join(rng.choices(["ab", "the", " ", " ", ".", "=", "7", "x9", "_", "É"], k=rng.randint(0, 60))) for _ in range(60)]
    want: dict = {}
    for t in texts:
        c = pii.Contexts(t)
        for s, e in zip(c.starts, c.ends):
            for p in c.of(s, e):
                want[p] = want.get(p, 0) + 1
    mask = np.zeros(1 << pii.FILTER_BITS, bool)
    some = set(rng.sample(sorted(want), len(want) // 2))
    mask[[pii.slot(p) for p in some]] = True
    got = pii.Places(mask).count([pii._TOKEN.findall(t) for t in texts])
    assert some <= got.keys() and all(got[p] == want[p] for p in got)


def test_long_tokens_make_no_difference_to_patterns():
    for n in (1, 79, 80, 5_000):
        word = "w" * n
        assert pii.Contexts(f"{word} mail 1.2.3.4 {word}").of(n + 6, n + 13) == ["1 mail", f"2 {word} mail", f"3 ^ {word} mail", f"b mail {word}", "c a a a"]


def test_redact_keeps_columns_rows_and_clean_texts(spark, awkward, empty):
    out = pii.redact(awkward)
    assert out.columns == awkward.columns and out.count() == len(AWKWARD)
    texts = {r.doc_id: r.text for r in out.collect()}
    assert texts[8] == "mail [EMAIL] or [IP] or [CARD] or [PHONE]." and texts[2] is None and texts[1] == AWKWARD[0][1]
    assert pii.redact(empty).count() == 0


# 5: word pieces.
def greedy(word, begin, rest):
    i = n = 0
    while i < len(word):
        for j in range(len(word), i, -1):
            if word[i:j] in (rest if i else begin):
                break
        else:
            return 1
        i, n = j, n + 1
    return n


def test_piece_counts_equal_greedy_matching(spark, awkward, empty):
    rng = random.Random(4)
    for _ in range(200):
        make = lambda: {"".join(rng.choices("abc", k=rng.randint(1, 4))) for _ in range(6)}
        begin, rest = make(), make()
        c = wordpiece.PieceCounter(begin, rest)
        for _ in range(60):
            w = "".join(rng.choices("abc", k=rng.randint(1, 10)))
            assert c.count(w) == greedy(w, begin, rest)
    begin, rest = wordpiece.read_pieces(__import__("spanwatch._tokenizer_assets", fromlist=["path"]).path(wordpiece.MODEL))
    got = sorted(((r.doc_id, r.n_words, r.n_tokens) for r in wordpiece.token_counts(awkward).collect()), key=str)
    want = [(d, len(w := re.findall(r"[^\x20\x09-\x0D]+", (t or "")[:3000])), sum(greedy(x, begin, rest) for x in w)) for d, t, *_ in AWKWARD if d not in (7, 9)]
    assert [g for g in got if g[0] not in (7, 9)] == sorted(want, key=str)
    assert wordpiece.token_counts(empty).count() == 0


# 6: byte-level BPE.
def test_bpe_equals_the_reference_library(spark, awkward, empty):
    from spanwatch import _tokenizer_assets
    import tiktoken

    ranks = bbpe.read_ranks(_tokenizer_assets.path(bbpe.RANKS))
    enc = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    got = sorted((tuple(r) for r in bbpe.round_trip(awkward).collect()), key=str)
    want = []
    for d, t, *_ in AWKWARD:
        ids = np.array(enc.encode_ordinary(t or ""), "<u4").tobytes()
        want.append((d, len(ids) // 4, hashlib.sha256(ids).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest()))
    assert got == sorted(want, key=str)
    assert bbpe.round_trip(empty).count() == 0
    ids = bbpe.encode(awkward)
    assert {(r.doc_id, bytes(r.decoded)) for r in bbpe.decode(ids).collect()} == {(d, (t or "").encode()) for d, t, *_ in AWKWARD}


def test_bpe_on_random_bytes_of_text():
    from spanwatch import _tokenizer_assets
    import tiktoken

    path = _tokenizer_assets.path(bbpe.RANKS)
    c, rng = bbpe.Codec(path), random.Random(5)
    enc = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=bbpe.read_ranks(path), special_tokens={})
    for _ in range(2_000):
        t = "".join(chr(rng.choice([rng.randint(32, 126), rng.randint(0xA0, 0x2FF), rng.randint(0x3040, 0x30FF), 0x1F600, 10, 9])) for _ in range(rng.randint(0, 40)))
        ids = c.encode(t)
        assert np.frombuffer(ids, "<u4").tolist() == enc.encode_ordinary(t) and c.decode(ids) == t.encode()


# 7: mixing.
def brute_targets(sizes, weights=(1, 2, 3), most=3):
    names = sorted((s for s in sizes if s is not None)) + [None] * (None in sizes)
    w = {s: weights[i % 3] for i, s in enumerate(names)}
    left, open_, out = float(sum(sizes.values())), set(names), {}
    while True:
        share = {s: left * w[s] / sum(w[x] for x in open_) for s in open_}
        over = {s for s in open_ if share[s] > most * sizes[s]}
        if not over:
            return out | share
        for s in over:
            out[s] = float(most * sizes[s])
            left -= out[s]
            open_.remove(s)
        if not open_:
            return out


def test_marks_never_leave_out_a_similar_pair(spark):
    rng = np.random.default_rng(5)
    base = rng.integers(0, 2**32, 6_000, dtype=np.uint32)
    sets = [np.unique(np.r_[base[:n], rng.integers(0, 2**32, more, dtype=np.uint32)]) for n in (1, 5, 90, 100, 600, 6_000) for more in (0, 3, 40)]
    rows = spark.createDataFrame([(i, len(s), s.view(np.int32).tolist()) for i, s in enumerate(sets)], "node bigint, n int, s array<int>")
    marks = [np.frombuffer(r.marks, np.uint8) for r in simhash._marks(rows).orderBy("node").collect()]
    sizes, every = np.array([len(s) for s in sets]), np.arange(len(sets))
    for i in every:
        shared = np.array([len(np.intersect1d(sets[i], s)) for s in sets])
        most = simhash.most_shared(sizes, marks, i, every)
        assert (most >= shared).all() and most[i] == sizes[i]
    apart = [np.arange(100, dtype=np.uint32) * 64 + k for k in range(2)]
    rows = spark.createDataFrame([(i, 100, s.view(np.int32).tolist()) for i, s in enumerate(apart)], "node bigint, n int, s array<int>")
    marks = [np.frombuffer(r.marks, np.uint8) for r in simhash._marks(rows).orderBy("node").collect()]
    assert simhash.most_shared(np.array([100, 100]), marks, 0, np.array([1]))[0] < 100


def test_similar_sets_share_one_of_their_rarest_shingles():
    rng = np.random.default_rng(24)
    pool = rng.choice(2**32 - 1, 400, replace=False).astype(np.uint32)
    common = rng.integers(0, 4, simhash.BINS).astype(np.uint8)
    similar = 0
    for _ in range(2_000):
        base = rng.choice(pool, rng.integers(1, 60), replace=False)
        a, b = (np.unique(np.r_[base[rng.random(len(base)) < 0.93], rng.choice(pool, rng.integers(0, 4))]) for _ in range(2))
        if not len(a) or not len(b):
            continue
        x, y = (simhash.rare_first(s, common, 0.8) for s in (a, b))
        if len(np.intersect1d(a, b)) >= 0.8 * len(np.union1d(a, b)):
            similar += 1
            assert len(np.intersect1d(x, y))
        early = simhash._earlier(x)
        assert all(set(early[i]) - {simhash.NONE} == set(sorted(x[:i])[: simhash.EARLIER]) for i in range(len(x)))
    assert similar > 300


def _variants(rng, count, changes):
    words = [f"w{i}" for i in range(2_000)]
    base = rng.choices(words, k=120)
    out = []
    for _ in range(count):
        t = list(base)
        for at in rng.sample(range(120), changes):
            t[at] = rng.choice(words)
        out.append(" ".join(t))
    return out


def test_texts_of_a_large_group_go_to_few_lists(spark):
    # Nearly every two meet under some mask, and none are similar enough: a text went to a bucket for nearly every mask.
    texts = _variants(random.Random(25), 300, 5)
    rows = [(i, fp - (fp >> 63 << 64), i, t) for i, t in enumerate(texts) for fp in [simhash.word_fingerprint(t.encode())]]
    nodes = spark.createDataFrame(rows, "node long, fp long, root long, body string")
    sets = nodes.join(simhash._shingle_sets(nodes.select("node", F.col("body").cast("binary").alias("body")), 5), "node")
    found = simhash.open_members(sets.select("node", "fp", "root", "n", "s"), 0.8)
    assert found.count() <= 3 * 300
    for list_over in (20, simhash.LIST_OVER):  # told once wherever they are, also in lists that masks divide
        near = simhash.open_members(sets.select("node", "fp", "root", "n", "s"), 0.5, list_over=list_over).collect()
        lists = {}
        for r in near:
            lists.setdefault(r.key, set()).add(r.node)
        together = {(a, b) for x in lists.values() for a in x for b in x if a < b}
        of = [simhash_shingles(t) for t in texts]
        masks = simhash.covering_masks(simhash.COVER)
        fps = [r[1] for r in rows]
        for a, b in combinations(range(300), 2):
            d = fps[a] ^ fps[b]
            if len(of[a] & of[b]) >= 0.5 * len(of[a] | of[b]) and (d & 2**64 - 1).bit_count() <= simhash.WIDE and any(d & m == 0 for m in masks):
                assert (a, b) in together


def simhash_shingles(text):
    w = text.split()
    return {" ".join(w[i : i + 5]) for i in range(len(w) - 4)}


def test_topk_queries_for_every_block_are_not_broadcast(spark):
    rows = spark.range(60).select(F.col("id").alias("point"), F.array(F.col("id"), F.lit(1).cast("long")).alias("v"))
    packed = lambda size: topk.stored(topk._packed(rows, "point", size, ["point"]), "packed")
    given = topk._first(packed(5), packed(7).withColumn("ask", F.col("point")), 2, 4)
    assert "SortMergeJoin" in (plan := given._jdf.queryExecution().executedPlan().toString()) and "BroadcastHashJoin" not in plan
    assert given.select("ask").distinct().count() == 60


def test_mix_targets_and_taken(spark, awkward, empty):
    rng = random.Random(6)
    rows = [(i, " ".join(["w"] * rng.randint(0, 30)), None, rng.choice(["a", "b", "c", "d", "é", None])) for i in range(400)]
    rows += [(1_000 + i, "w " * 3_000, None, "hot") for i in range(20)]
    for table in (docs_of(spark, rows), awkward):
        got = mixing.mix(table).collect()
        by_source = {(r.doc_id, r.size): r for r in got}
        sizes: dict = {}
        for r in table.collect():
            n = len(re.findall(r"[^\x20\x09-\x0D]+", r.text or ""))
            sizes[r.source] = sizes.get(r.source, 0) + n
            assert (r.doc_id, n) in by_source
        want = brute_targets(sizes)
        for r in table.collect():
            x = by_source[r.doc_id, len(re.findall(r"[^\x20\x09-\x0D]+", r.text or ""))]
            assert x.source_size == sizes[r.source] and math.isclose(x.target, want[r.source], rel_tol=1e-9, abs_tol=1e-9)
        assert all(0 <= r.taken <= 3 * r.size for r in got) and len(got) == table.count()
        taken: dict = {}
        keyed = {(r.doc_id, r.source) for r in table.collect()}
        source = dict(keyed)
        for r in got:
            taken[source[r.doc_id]] = taken.get(source[r.doc_id], 0) + r.taken
        assert all(abs(taken[s] - want[s]) <= 1 for s in want)
        assert sorted(map(str, got)) == sorted(map(str, mixing.mix(table.repartition(3)).collect()))
    assert mixing.mix(empty).count() == 0


def test_mix_comes_in_training_order(spark):
    docs = docs_of(spark, [(i, "w " * (1 + i * 7 % 30), None, "abc"[i % 3]) for i in range(300)])
    got = mixing.mix(docs).collect()
    order = [(r.position, r.doc_id) for r in got]
    assert len(got) == 300 and order == sorted(order)


def test_mixed_documents_follow_the_plan(spark, awkward):
    plan = {(r.doc_id, r.size): r for r in mixing.mix(awkward).collect()}
    got = mixing.mixed_documents(awkward)
    assert got.columns == awkward.columns
    count: dict = {}
    for r in got.collect():
        count[r.doc_id] = count.get(r.doc_id, 0) + 1
    repeats = {d: sum(r[0] == d for r in AWKWARD) for d, *_ in AWKWARD}
    for (d, size), r in plan.items():
        if repeats[d] == 1:
            assert count.get(d, 0) == (math.ceil(r.taken / size) if size else 1)


def test_training_position_inverts_the_schedule(spark):
    for slope in (-0.5, 0.0, 0.5):
        df = spark.range(0, 11).select((F.col("id") / 10).alias("share")).select("share", mixing.position(F.col("share"), F.lit(slope)).alias("u"))
        for r in df.collect():
            assert abs((1 - slope) * r.u + slope * r.u**2 - r.share) < 1e-9


# 8: language identification.
def brute_phrases(text, sample, strip=langid.STRIP):
    n = 0
    for at in range(0, len(text), strip):
        part, i = text[at : at + strip], 0
        while i < len(part):
            j = i + 1
            while j <= len(part) and part[i:j] in sample:
                j += 1
            i = max(j - 1, i + 1)
            n += 1
    return n


def test_phrases_equal_brute_force():
    rng = random.Random(7)
    sample = "".join(rng.choices("abc ", k=300))
    m = langid.LanguageModel(["x", "y"], [sample, "".join(rng.choices("abd ", k=200))])
    texts = ["".join(rng.choices("abcdz ", k=rng.choice([1, 5, 50, 1023, 1024, 1025, 3000]))) for _ in range(40)]
    got = m.phrases(texts)
    for t, row in zip(texts, got):
        for s, n in zip(m.samples, row):
            assert n == brute_phrases(t, s)


def test_languages_are_told_apart_and_blank_texts_unknown(spark, awkward, empty):
    words = {"en": "the of and to in that is was for it with as his on be at by".split(), "de": "der die und in den von zu das mit sich des auf für ist im dem nicht".split(), "fr": "de la le et les des en un du une que est pour qui dans a par".split()}
    rng = random.Random(8)
    rows = [(i, " ".join(rng.choices(words[k], k=30)), k, "a") for i, k in ((i, rng.choice(list(words))) for i in range(300))]
    got = {r.doc_id: r for r in langid.identify(docs_of(spark, rows)).collect()}
    held = [i for i in got if zlib.crc32(str(i).encode()) % 4 == 2]
    assert [i for i in got if got[i].held_out] == [i for i in got if i in held]
    assert np.mean([got[i].lang_pred == rows[i][2] for i in held]) > 0.97
    assert all(0 <= r.score <= 1 for r in got.values())
    odd = {(r.doc_id, r.lang_pred) for r in langid.identify(awkward).collect()}
    assert {(2, "und"), (3, "und"), (4, "und")} <= odd and len(odd) == len(AWKWARD) - 1
    assert langid.identify(empty).count() == 0
    kept = langid.reject_unknown(awkward)
    assert kept.columns == awkward.columns and kept.count() == len(AWKWARD) - 3
    unlabelled = docs_of(spark, [(1, "some text", None, "a")])
    assert langid.identify(unlabelled).first().lang_pred == "und"


def test_copies_take_one_place_in_the_language_sample(spark):
    texts = [f"text number {chr(97 + i % 26)}{chr(97 + i // 26)} of many" for i in range(100)]
    h = {r.text: r.h for r in docs_of(spark, [(i, t, "en", "a") for i, t in enumerate(texts)]).select("text", F.xxhash64("text").alias("h")).collect()}
    first = min(texts, key=h.get)
    rows = [(i, t, "en", "a") for i, t in enumerate(texts + [first] * 200)]
    sample = langid.fit(docs_of(spark, rows)).samples[0]
    assert sample.count(first) == 1
    assert sum(t in sample for t in texts) == langid.SAMPLE_DOCS


# 9: toxicity.
def example_table(rows, labels):
    import pyarrow as pa

    bags = [sorted(r.items()) for r in rows]
    return pa.table({"doc_id": pa.array(range(len(rows)), pa.int64()), "toxic": pa.array(labels, pa.int32()), "words": pa.array([[w for w, _ in r] for r in bags], pa.list_(pa.binary())), "counts": pa.array([[n for _, n in r] for r in bags], pa.list_(pa.int32()))})


def test_nearest_examples_are_exact_over_all_words():
    rng = random.Random(9)
    vocabulary = [f"w{i}".encode() for i in range(700)]
    draw = lambda: rng.choices(vocabulary, [1 / (i + 1) for i in range(700)], k=rng.randint(0, 60))
    rows = [dict(sorted({w: 1 + d.count(w) for w in d}.items())) for d in (draw() for _ in range(500))]
    rows[7], rows[8] = rows[6], {}
    m = toxicity.indexed(example_table(rows, [int(rng.random() < 0.3) for _ in rows]), 7)
    assert len(m.names) == len({w for r in rows for w in r}) and len(m.ids) == sum(bool(r) for r in rows)
    dense = np.zeros((500, len(m.names)))
    for i, r in enumerate(rows):
        terms, q = m.query(r)
        dense[i, terms] = q
    looked = []
    for i, r in enumerate(rows[:80]):
        s = np.round(dense @ dense[i], 12)
        want = [j for j in np.lexsort((np.arange(500), -s)) if s[j] > 0][:7]
        near, cosines, seen = m.nearest(*m.query(r))
        looked.append(seen)
        assert m.ids[near].tolist() == want and np.allclose(cosines, s[want])
        if r:
            without = [j for j in np.lexsort((np.arange(500), -s)) if s[j] > 0 and j != i][:7]
            assert m.ids[m.nearest(*m.query(r), without=m.place[i])[0]].tolist() == without
    assert np.mean(looked) < 450
    votes = np.array([m.own_vote(i) for i in range(len(m.ids))])
    m.calibrate(votes)
    assert all(a <= b for a, b in zip(m.levels, m.levels[1:]))


def test_toxic_words_are_learnt_and_clean_texts_left_alone(spark, awkward, empty):
    rng = random.Random(10)
    plain = [f"w{i}" for i in range(200)]
    rows, labels = [], []
    for i in range(600):
        bad = rng.random() < 0.2
        w = rng.choices(plain, k=40)
        if bad:
            w[rng.randrange(40)] = rng.choice(["Awful!", "horrid", "vile,"])
        rows.append((i, " ".join(w), "en", "a"))
        labels.append((i, 1, int(bad)))
    table = spark.createDataFrame(labels, "doc_id bigint, quality int, toxic int")
    got = {r.doc_id: r for r in toxicity.classify(docs_of(spark, rows), table).collect()}
    held = [i for i in got if got[i].held_out]
    assert np.mean([got[i].predicted == labels[i][2] for i in held]) > 0.98
    assert all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.3) and r.evidence for r in got.values())
    assert any("vile" in r.terms for r in got.values())
    assert all(zlib.crc32(str(e).encode()) % 4 != 2 for r in got.values() for e in r.evidence)
    none = spark.createDataFrame([], "doc_id bigint, quality int, toxic int")
    assert {(r.score, r.predicted) for r in toxicity.classify(awkward, none).collect()} == {(0.0, 0)}
    assert toxicity.classify(awkward, table).count() == len(AWKWARD)
    assert toxicity.classify(empty, table).count() == 0


def test_conflicting_and_repeated_labels_give_one_answer(spark):
    rows = [(i, f"text {i} of some words " + ("vile" if i % 3 == 0 else "fine"), "en", "a") for i in range(60)]
    rows += [(5, "another text of the same id", "en", "a"), (5, "another text of the same id", "en", "b")]
    labels = [(i, 1, int(i % 3 == 0)) for i in range(60)] + [(4, 0, 1), (4, 0, 0), (None, 0, 1), (9, 0, None)]
    docs = docs_of(spark, rows)
    first, second = (spark.createDataFrame(x, "doc_id bigint, quality int, toxic int") for x in (labels, labels[::-1]))
    run = lambda t: sorted(map(str, toxicity.classify(docs, t).collect()))
    assert run(first) == run(second.repartition(3))
    bound = toxicity.examples(docs, first, 10, 40)
    assert len(bound) <= 10 and sum(map(len, bound.column("words").to_pylist())) <= 40


# 10: token files.
def test_files_round_trip(spark, awkward, empty):
    from spanwatch import _tokenizer_assets
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path(binout.VOCABULARY))
    got = binout.round_trip(awkward).orderBy("start").collect()
    order = sorted(AWKWARD, key=lambda r: (r[0] is not None, r[0] or 0))
    at = 0
    for r, (d, text, *_) in zip(got, order):
        ids = np.array([*t.encode(text or "", add_special_tokens=False).ids, 1], "<u4")
        assert (r.doc_id, r.start, r.n_tokens, r.ids_crc32) == (d, at, len(ids), zlib.crc32(ids.tobytes()))
        at += len(ids)
    assert len(got) == len(AWKWARD) and binout.round_trip(empty).count() == 0


def test_words_equal_the_whole_text():
    from spanwatch import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path(binout.VOCABULARY)
    t, w, rng = Tokenizer.from_file(path), binout.Words(path), random.Random(11)
    texts = ["".join(chr(rng.choice([rng.randint(32, 126), rng.randint(0xA0, 0x24F), rng.randint(0x300, 0x320), 0x130, 0x3A3, 46, 44, 32, 39, 0x212A, rng.randint(0x4E00, 0x4E20)])) for _ in range(rng.randint(0, 60))) for _ in range(1_500)]
    texts += [f"a <|endoftext|> b{i} <|EndOfText|> x<|startoftext|>y  Word" for i in range(3)] + ["<|endoftext|>", "<|endoftext"]
    assert w.by_run and np.frombuffer(w.encode(["a <|endoftext|> b"])[0], w.kind).tolist() == [320, 49407, 321]
    for text, ids in zip(texts, w.encode(texts)):
        assert np.frombuffer(ids, w.kind).tolist() == t.encode(text, add_special_tokens=False).ids, repr(text)


def test_another_tokenizer_takes_the_whole_chain():
    from spanwatch import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    t, w = Tokenizer.from_file(path), binout.Words(path)
    texts = ["Some  words, and\nlines <|endoftext|> é", "", "A b"]
    assert not w.by_run
    assert [np.frombuffer(x, w.kind).tolist() for x in w.encode(texts)] == [t.encode(x, add_special_tokens=False).ids for x in texts]


@pytest.mark.parametrize("kind", ["<u2", "<u4"])
def test_packed_blocks_round_trip(kind):
    rng = np.random.default_rng(12)
    top = 1 << (16 if kind == "<u2" else 32)
    for n in (0, 1, 127, 128, 129, 5_000):
        ids = (rng.pareto(0.7, n) * 50).clip(0, top - 1).astype(kind)
        if n > 3:
            ids[3] = top - 1
        lengths = np.array([n // 2, n - n // 2])
        f = binout.PackedFile(binout.pack_file([5, None], lengths, ids, 9))
        assert f.ids().tolist() == ids.tolist() and f.doc_ids == [5, None] and f.before == 9
        assert [x for i in range(f.blocks) for x in f.block_ids(i)] == ids.tolist()


# 2 and 4: vectors.
def vectors_of(spark, rows):
    return spark.createDataFrame(rows, "vec_id bigint, embedding array<float>, label int, v string, curve int")


def awkward_vectors(n=260, dim=8, seed=13):
    rng = np.random.default_rng(seed)
    x = rng.standard_normal((n, dim)).astype(np.float32)
    x[40:140] = x[40]  # a very common vector
    rows = [(i, [float(v) for v in r], 0, "a", 1) for i, r in enumerate(x)]
    bad = [(1_000, None, 0, "a", 1), (1_020, [], 0, "a", 1), (1_040, [0.0] * dim, 0, "a", 1), (1_060, [None] + [1.0] * (dim - 1), 0, "a", 1), (1_100, [float("nan")] * dim, 0, "a", 1), (1_200, [float("inf")] * dim, 0, "a", 1), (1_300, [1.0], 0, "a", 1)]
    return x.astype(float), rows + bad


def brute_nearest(rows, k=20, every=20):
    """query_id -> [(vec_id, score)] by definition, over common components."""
    usable = [(i, np.array(v, float)) for i, v, *_ in rows if i is not None and v and all(x is not None and math.isfinite(x) for x in v) and any(v)]
    out = {}
    for q in sorted({i for i, _ in usable if i % every == 0}):
        pairs = [(-round(float(v[: min(len(v), len(w))] @ w[: min(len(v), len(w))]), 9), j) for i, v in usable if i == q for j, w in usable if j != q]
        out[q] = [(j, -s) for s, j in sorted(pairs)[:k]]
    return out


def test_nearest_neighbours_are_found(spark):
    x, rows = awkward_vectors()
    rows = [(i, None if v is None else [None if a is None else float(np.float32(a)) for a in v], *more) for i, v, *more in rows]
    rows += [(20, rows[7][1], 0, "a", 1), (20, rows[20][1], 0, "a", 1), (45, rows[45][1], 0, "a", 1), (100, [2.0] * 11, 0, "a", 1), (None, [1.0] * 8, 0, "a", 1)]
    df = vectors_of(spark, rows)
    want = brute_nearest(rows)
    for window in (64, 2048):
        got: dict = {}
        for r in ann.nearest(df, window=window).orderBy("query_id", "rank").collect():
            got.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
        assert sorted(got) == sorted(want)
        hit = 0
        for q, found in got.items():
            assert [r for r, _, _ in found] == list(range(1, 21))
            truth = [s for _, s in want[q]]
            assert all(s <= t + 1e-6 for (_, _, s), t in zip(found, truth))
            hit += sum(s >= truth[-1] - 1e-6 for _, _, s in found)
            if window == 2048:
                assert [v for _, v, _ in found] == [v for v, _ in want[q]]
        assert hit >= 0.9 * 20 * len(got)
    assert ann.nearest(df.where("vec_id < 0")).count() == 0
    few = ann.nearest(df.where("vec_id in (0, 1, 2)")).orderBy("rank").collect()
    assert [r.query_id for r in few] == [0, 0]


def test_one_window_suffices_on_clustered_vectors(spark):
    rng = np.random.default_rng(16)
    centres = rng.standard_normal((60, 32)) * 4
    x = (np.repeat(centres, 100, axis=0) + rng.standard_normal((6_000, 32)) * 0.3).astype(np.float32)
    rows = [(int(i), [float(v) for v in x[j]]) for j, i in enumerate(rng.permutation(6_000))]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>")
    points, _, asks = ann.points_and_asks(ann.usable(df), 20, 20)
    sample = np.array([r.v for r in points.limit(2_000).collect()])
    placed = ann.stored(ann._placed(points, ann.Curves(sample), 128), "windows")
    curves, reach, windows = ann.chosen(points, placed, asks, 20, 0.95)
    assert windows == 47 and len(curves) * (2 * reach + 1) < 0.13 * windows * 2
    want = brute_nearest(rows)
    got: dict = {}
    for r in ann.nearest(df, window=128).collect():
        got.setdefault(r.query_id, set()).add(r.vec_id)
    assert np.mean([len(got[q] & {v for v, _ in found}) / 20 for q, found in want.items()]) >= 0.9


def test_choice_of_curves_and_reach():
    far = np.array([[0, 9, 9], [9, 0, 9], [0, 9, 1], [9, 0, 1]])
    assert ann.least_reading(far, 20, 1.0) == ((0, 1), 0)
    assert ann.least_reading(np.array([[3, 3]]), 20, 0.95) == ((0, 1), 3)
    assert ann.least_reading(far, 1, 0.95) == ((0,), 0)


def test_hilbert_neighbours_in_key_are_neighbours_in_space():
    grid = np.stack(np.meshgrid(*[np.arange(8)] * 3, indexing="ij"), -1).reshape(-1, 3)
    keys = ann.hilbert_keys(grid, 3)
    assert sorted(keys) == list(range(512))
    path = grid[np.argsort(keys)]
    assert (np.abs(np.diff(path, axis=0)).sum(axis=1) == 1).all()


def brute_top(rows, k, every, scale=1024, lowest=-math.inf):
    """(query_id, rank, vec_id, score) by definition: every row of a query id against every row of another id."""
    c = [(i, [math.floor(scale * float(np.float32(x))) for x in v]) for i, v, *_ in rows if i is not None and v is not None and all(x is not None and math.isfinite(x) for x in v)]
    out = []
    for q in sorted({i for i, _ in c if i % every == 0}):
        pairs = sorted((-sum(x * y for x, y in zip(v, w)), j) for i, v in c if i == q for j, w in c if j != q)
        out += [(q, r + 1, j, -s) for r, (s, j) in enumerate(pairs[:k])]
    return out


def test_top_k_is_exact(spark):
    x, rows = awkward_vectors()
    rows[60] = (60, [float(v) * 3 for v in rows[60][1]], 0, "a", 1)
    rows += [(20, [float(v) for v in x[7]], 0, "a", 1), (20, [float(v) for v in x[20]], 0, "a", 1), (45, [float(v) for v in x[45]], 0, "a", 1), (100, [2.0] * 11, 0, "a", 1), (None, [1.0] * 8, 0, "a", 1)]
    df = vectors_of(spark, rows)
    for how, k, every in (({}, 10, 100), ({"rows": 64, "queries": 4, "depth": 5, "lists": 3}, 3, 20), ({"rows": 64, "queries": 4, "depth": 4, "lists": 8}, 12, 20)):
        got = [tuple(r) for r in topk.top(df, k=k, every=every, **how).orderBy("query_id", "rank").select("query_id", "rank", "vec_id", "score").collect()]
        assert got == brute_top(rows, k, every)
    assert topk.top(df.where("vec_id < 0")).count() == 0
    assert [tuple(r) for r in topk.top(df.where("vec_id in (0, 5)")).select("query_id", "rank", "vec_id", "score").collect()] == brute_top([r for r in rows if r[0] in (0, 5)], 10, 100)


def test_repeated_ids_equal_the_query_s_own_sql(spark, tmp_path):
    import duckdb

    from spanwatch.llm import queries

    x, rows = awkward_vectors()
    keep = [(i, v) for i, v, *_ in rows if v is not None and all(a is not None and math.isfinite(a) for a in v) and len(v) == 8]
    keep += [(0, keep[3][1]), (100, keep[9][1]), (100, keep[100][1]), (33, keep[4][1])]
    spark.createDataFrame(keep, "vec_id bigint, embedding array<float>").coalesce(1).write.parquet(str(tmp_path / "embeddings.parquet"))
    got = sorted(tuple(r) for r in queries.QUERIES["op4_topk"](spark, str(tmp_path)).select("query_id", "rank", "vec_id", "score").collect())
    duckdb.sql(f"create or replace view embeddings as from '{tmp_path}/embeddings.parquet/*.parquet'")
    assert got == sorted(duckdb.sql(queries.ORACLE_SQL["op4_topk"]).fetchall()) and len(got) > 20


def test_three_phases_multiply_less_than_all_pairs_on_skewed_vectors(spark):
    rng = np.random.default_rng(17)
    n, dim = 4_000, 16
    x = rng.standard_normal((n, dim)) * (rng.pareto(1.5, n)[:, None] + 0.05)
    rows = [(i, [float(np.float32(v)) for v in r]) for i, r in enumerate(x)]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>")
    made = topk.phases(df, k=5, every=100, rows=1_000, queries=16, depth=16)
    spent = {name: made[name].agg(F.coalesce(F.sum("products"), F.lit(0))).first()[0] for name in ("given", "led", "found")}
    asks, everything = 40, 40 * n * dim
    assert sum(spent.values()) < 0.6 * everything, spent
    assert spent["led"] <= asks * 2 * 6 * dim and spent["found"] < 0.2 * everything
    opened = made["open"].agg(F.sum(F.size("at"))).first()[0]
    assert opened < 0.05 * asks * n
    got = [tuple(r) for r in topk.top(df, k=5, every=100, rows=1_000, queries=16, depth=16).orderBy("query_id", "rank").select("query_id", "rank", "vec_id", "score").collect()]
    c = np.floor(1024 * np.array([r[1] for r in rows])).astype(np.int64)
    want = []
    for q in range(0, n, 100):
        s = c @ c[q]
        want += [(q, r + 1, int(j), int(s[j])) for r, j in enumerate([j for j in np.lexsort((np.arange(n), -s)) if j != q][:5])]
    assert got == want


def test_products_beyond_doubles_are_exact_and_beyond_longs_refused(spark):
    a = np.array([[2**40 + 1, 3]], np.int64)
    assert topk.Block(a, a, 2).whole(0, np.array([0]))[0] == (2**40 + 1) ** 2 + 9
    assert topk.Block(np.array([[1, 1]], np.int64), a, 2).whole(0, np.array([0]))[0] == 2**40 + 4
    large = lambda v: spark.createDataFrame([(0, [v] * 64), (1, [v] * 64)], "vec_id bigint, embedding array<double>")
    assert topk.top(large(6.0e4)).first().score == 64 * (1024 * 60_000) ** 2
    for v in (6.5e5, 1e6, 1e300):
        with pytest.raises(Exception, match="64-bit"):
            topk.top(large(v)).collect()


def test_pipeline_runs_over_awkward_rows(spark, tmp_path, awkward):
    import corpus_pipeline

    awkward.write.parquet(str(tmp_path / "documents.parquet"))
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language_id", "near_dedup", "personal_data", "mix_sources", "token_ids"]
    docs = spark.read.parquet(str(tmp_path / "documents.parquet"))
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, str(tmp_path))
        if name != "token_ids":
            assert out.columns == awkward.columns
            out.write.parquet(str(tmp_path / name))
            docs = spark.read.parquet(str(tmp_path / name))
    last = {(r.doc_id, r.n_tokens, r.ids_sha256) for r in out.collect()}
    run = {(r.doc_id, r.n_tokens, r.ids_sha256) for r in corpus_pipeline.run(spark, str(tmp_path)).collect()}
    assert last == run and last


def test_language_samples_hold_whole_texts_within_their_bound(spark):
    rng = random.Random(33)
    rows = [(i, " ".join(rng.choices("ab cd ef gh ij".split(), k=rng.randint(5, 400))), "xx", "a") for i in range(80)]
    rows += [(100, "zz " * 4_000, "long", "a"), (101, "no", "short", "a")]
    m = langid.fit(docs_of(spark, rows), sample_chars=9_000)
    share = 3_000
    assert m.languages == ["long", "short", "xx"] and all(len(s) <= share for s in m.samples)
    whole = [langid.normalise(r[1]) for r in rows if r[2] == "xx"]
    left = m.samples[2]
    for t in sorted(whole, key=len, reverse=True):
        left = left.replace(" " + t, "", 1)
    assert left == "" and len(m.samples[2]) > 0.7 * share and len(m.samples[0]) == share
