"""Exact copies, near copies, repeated passages and contamination against brute force, with the awkward cases of each."""

import hashlib
import random
import re
import zlib

import pytest

from colocate.llm import bytewise, common, decontaminate, exact_dedup, near_join, repeats

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, score double"


def frame(spark, texts, ids=None):
    return spark.createDataFrame([(i, t, None, "s", None, 0.5) for i, t in zip(ids or range(len(texts)), texts, strict=True)], SCHEMA)


@pytest.fixture(scope="module")
def texts():
    random.seed(11)
    words = ["".join(random.choice("abcdeé") for _ in range(random.randint(1, 7))) for _ in range(300)]
    say = lambda n: " ".join(random.choice(words) for _ in range(n))
    passage, out = say(40), [None, "", " \t\n", "a", "A  b\nc", "a b c", "four words are here", "FOUR words\tare here"]
    for n in (3, 4, 5, 6, 8, 12, 30, 60, 200, 3000):
        base = say(n)
        out += [base, base, base.replace(" ", "  ", 3), base.upper() if n < 50 else base + " tail"]
        w = base.split()
        for cut in (1, max(1, n // 20), max(1, n // 9), max(1, n // 4)):
            w2 = list(w)
            for _ in range(cut):
                w2[random.randrange(len(w2))] = "x" + str(random.random())
            out.append(" ".join(w2))
        out.append(say(n) + " " + passage + " " + say(n))
    random.shuffle(out)
    return out


def test_exact_groups(spark, texts):
    got = {r.doc_id: r for r in exact_dedup.exact_duplicates(frame(spark, texts)).collect()}
    norm = [re.sub(r"[\x20\x09-\x0D]+", " ", t or "") for t in texts]
    for i, t in enumerate(norm):
        same = [j for j, u in enumerate(norm) if u == t]
        assert (got[i].keep_id, got[i].group_size, got[i].kept, got[i].text_sha256) == (same[0], len(same), same[0] == i, hashlib.sha256(t.encode()).hexdigest())


def test_exact_recipes_tell_colliding_identifiers_apart(spark):
    parts = exact_dedup.recipes(frame(spark, ["one", "two", "one", None]))
    fake = parts.selectExpr("monotonically_increasing_id() AS row", "doc_id", "text_sha256", "transform(parts, p -> named_struct('chunk_id', 7L, 'chunk_sha', p.chunk_sha)) AS parts")
    collided = exact_dedup.unverified(exact_dedup.chunk_store(fake))
    assert [r[0] for r in collided.collect()] == [7]
    assert [r.group_size for r in sorted(exact_dedup.group_equal(fake, collided).collect())] == [2, 1, 2, 1]


def test_hot_keys_are_looked_up_apart(spark, monkeypatch):
    monkeypatch.setattr(common, "FEW_ROWS", 0)
    rows = spark.createDataFrame([(k if k % 3 else 0, k) for k in range(3000)] + [(None, -1)], "key long, n long")
    values = spark.createDataFrame([(k, -k) for k in range(0, 3000, 2)], "key long, v long")
    assert [r[0] for r in common.hot_keys(rows, "key").collect()] == [0]
    for how in ("inner", "left"):
        assert sorted(common.lookup(rows, values, "key", how).collect(), key=str) == sorted(rows.join(values, "key", how).collect(), key=str)


def test_names_that_differ_in_case_or_repeat(spark):
    texts = ["same text of a row here", "same text of a row here", "other text", None]
    clash = frame(spark, texts).withColumnRenamed("score", "Doc_Id").withColumnRenamed("source", "TEXT").withColumnRenamed("lang", "n_chars ")
    for call in (exact_dedup.exact_duplicates, near_join.similarity_components, repeats.remove_repeats):
        assert sorted(r.doc_id for r in call(clash).select("doc_id").collect()) == [0, 1, 2, 3]
    assert exact_dedup.drop_exact_duplicates(clash).columns == clash.columns and exact_dedup.drop_exact_duplicates(clash).count() == 3
    assert near_join.drop_near_duplicates(clash).count() == 3
    assert decontaminate.drop_contaminated(clash, spark.createDataFrame([(1, "other text")], "item_id long, text string")).toDF(*"abcdef").count() == 3


def test_many_different_short_texts_do_not_meet(spark):
    docs = spark.range(20_000).selectExpr("id AS doc_id", "concat('w', id) AS text")
    got = near_join.similarity_components(docs)
    assert got.filter("component_id = doc_id AND n_shingles = 1").count() == 20_000


def test_very_long_near_equal_texts(spark):
    long = " ".join(f"w{k}" for k in range(1_000_000))
    got = near_join.similarity_components(frame(spark, [long, long + " tail", "w1 " + long, "w1 w2"])).collect()
    assert sorted((r.doc_id, r.n_shingles, r.component_id) for r in got) == [(0, 999_996, 0), (1, 999_997, 0), (2, 999_997, 0), (3, 1, 3)]


@pytest.mark.parametrize(("packed", "hot"), [(50, 24), (1500, 2), (100_000, 5)])
def test_groups_beyond_the_bounds_lose_no_link(spark, monkeypatch, packed, hot):
    """Many sets that share signatures without being similar, and clusters among them, with every bound made small."""
    for name, value in (("LARGE_GROUP", 3), ("MERGE_GROWTH", 1), ("BLOCK_MEMBERS", 4), ("BEST_ROUNDS", 1), ("CENTRE_PAIRS", 2), ("PACKED_SIGNATURES", packed), ("EDGES_A_PARTITION", 20), ("LOCAL_HOT", hot), ("SLICE_ROWS", packed)):
        monkeypatch.setattr(near_join, name, value)
    for name, value in (("FEW_ROWS", 10), ("HOT_ROWS", 5), ("ROWS_A_FILE", 50)):
        monkeypatch.setattr(common, name, value)
    random.seed(8)
    passage, texts = [f"p{k}" for k in range(60)], []
    for k in range(60):
        tail = [f"t{k % 12}x{j}" for j in range(random.choice([6, 12, 18]))]
        cut = random.randrange(0, 8)
        texts.append(" ".join(passage[cut:] + tail))
    assert sorted(tuple(r) for r in near_join.similarity_components(frame(spark, texts)).collect()) == brute_components(texts)


def shingles(t):
    w = [x for x in re.split(r"[\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or "")) if x]
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()


def brute_components(texts):
    sets = [shingles(t) for t in texts]
    comp = list(range(len(texts)))

    def root(x):
        while comp[x] != x:
            x = comp[x]
        return x

    for i in range(len(sets)):
        for j in range(i):
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                a, b = root(i), root(j)
                comp[max(a, b)] = min(a, b)
    return [(i, len(s), root(i)) for i, s in enumerate(sets)]


def test_near_components(spark, texts):
    assert sorted(tuple(r) for r in near_join.similarity_components(frame(spark, texts)).collect()) == brute_components(texts)


def test_near_chain_without_common_centre(spark):
    random.seed(4)
    words = [str(n) for n in range(400)]
    texts = []
    for step in range(30):
        texts.append(" ".join(words))
        words[step * 10 : step * 10 + 3] = [f"n{step}{k}" for k in range(3)]
    assert sorted(tuple(r) for r in near_join.similarity_components(frame(spark, texts)).collect()) == brute_components(texts)


def test_similar_sets_share_a_signature():
    import numpy as np

    rng = np.random.RandomState(5)
    for size in (1, 2, 4, 5, 7, 20, 100, 600, 3000):
        for _ in range(20):
            x = rng.randint(0, 2**63, size, dtype=np.int64).astype(np.uint64)
            drop = int(size * 0.2)
            y = np.concatenate([x[: size - drop], rng.randint(0, 2**63, rng.randint(0, drop + 1), dtype=np.int64).astype(np.uint64)])
            x, y = np.unique(x), np.unique(y)
            common = len(np.intersect1d(x, y))
            if common < len(x) and 100 * common >= 80 * (len(x) + len(y) - common):
                (p, own_p), (q, own_q) = near_join.signatures(x), near_join.signatures(y)
                assert np.intersect1d(p[own_p], q).size or np.intersect1d(p, q[own_q]).size
                assert near_join.difference_bound(near_join.cell_counts(x), near_join.cell_counts(y)) <= len(x) + len(y) - 2 * common


@pytest.mark.parametrize("hot", [24, 2])
def test_repeats(spark, texts, monkeypatch, hot):
    monkeypatch.setattr(repeats, "LOCAL_HOT", hot)
    got = {r.doc_id: r for r in repeats.remove_repeats(frame(spark, texts)).collect()}
    raw, first = [(t or "").encode() for t in texts], {}
    for d, b in enumerate(raw):
        for i in range(len(b) - 49):
            first.setdefault(b[i : i + 50], d)
    for d, b in enumerate(raw):
        gone = [False] * len(b)
        for i in range(len(b) - 49):
            if first[b[i : i + 50]] < d:
                gone[i : i + 50] = [True] * 50
        kept = bytes(c for c, g in zip(b, gone, strict=True) if not g)
        spans = sum(g and not (i and gone[i - 1]) for i, g in enumerate(gone))
        assert (got[d].n_bytes, got[d].n_removed, got[d].n_spans, got[d].kept_sha256) == (len(b), sum(gone), spans, hashlib.sha256(kept).hexdigest())


def test_strings_with_one_hash_are_told_apart(monkeypatch):
    import numpy as np

    data = np.frombuffer(b"abcabcabdaab", np.uint8)
    start, size = np.array([0, 3, 6, 9, 9]), np.array([3, 3, 3, 2, 3])
    want = [0, 0, 1, 2, 3]
    for broken in (False, True):
        if broken:
            monkeypatch.setattr(repeats, "mix", lambda x: x * np.uint64(0))
        first, which = repeats.distinct_strings(data, start, size)
        groups = [first[w] for w in which]
        assert [groups.index(g) for g in groups] == [0, 0, 2, 3, 4] and len(first) == len(set(want))


def test_repeats_with_null_strided_and_repeated_ids(spark):
    random.seed(12)
    passage = " ".join(str(random.random()) for _ in range(8))
    texts = [passage + str(k % 7) for k in range(60)]
    ids = [None] * 20 + [13 * k for k in range(20)] + [5] * 20
    got = repeats.remove_repeats(frame(spark, texts, ids)).collect()
    assert len(got) == 60
    for r in got:
        assert (r.n_removed > 0) == (r.doc_id is None or r.doc_id > 0)


def test_collection_order_is_the_suffix_order():
    import numpy as np

    random.seed(1)
    for depth in (1, 3, 9):
        docs = [bytes(random.choice(b"ab\0") for _ in range(random.randint(1, 12))) for _ in range(30)]
        size = np.array([len(s) for s in docs])
        place = np.cumsum(size + 1) - (size + 1)
        text = np.zeros(int((size + 1).sum()), dtype=np.uint8)
        for p, s in zip(place, docs, strict=True):
            text[p : p + len(s)] = np.frombuffer(s, np.uint8)
        order, border = repeats.collection_order(text, place, place + size, depth)
        suffixes = [bytes(text[p : (e := place + size)[np.searchsorted(place, p, side="right") - 1]]) for p in order]
        assert suffixes == sorted(suffixes) and len(e)
        assert all((a[:depth] != b[:depth]) == border[n + 1] for n, (a, b) in enumerate(zip(suffixes, suffixes[1:], strict=False)))


def words(t):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))


def brute_contamination(docs, items):
    out = []
    for i, t in enumerate(docs):
        w, hit, names = words(t), set(), set()
        for item, u in items:
            v = words(u)
            n = min(13, len(v))
            grams = {tuple(v[k : k + n]) for k in range(len(v) - n + 1)} if v else set()
            for k in range(len(w) - n + 1 if v else 0):
                if tuple(w[k : k + n]) in grams:
                    hit |= set(range(k, k + n))
                    names.add(str(item))
        out.append((i, len(w), len(hit), len(names), hashlib.sha256(",".join(sorted(names)).encode()).hexdigest(), bool(hit) and 20 * len(hit) >= len(w)))
    return out


def brute_matches(docs, items):
    out = {}
    for i, t in enumerate(docs):
        w, got = words(t), []
        for item, u in items:
            v, at = words(u), set()
            n = min(13, len(v))
            for p in range(len(w) if v else 0):
                for j in range(len(v) - n + 1):
                    k = 0
                    while j + k < len(v) and p + k < len(w) and v[j + k] == w[p + k]:
                        k += 1
                    if k >= n:
                        at.add((p, p + k))
            got += [(str(item), a, b - a) for a, b in at if not any(x <= a and b <= y and (x, y) != (a, b) for x, y in at)]
        out[i] = sorted(got)
    return out


def test_all_matches_have_their_place_and_their_own_length(spark):
    item = [f"w{k}" for k in range(40)]
    twice = ["x", *item[5:20], "y", "z", *item[20:40]]
    docs = [" ".join(twice), " ".join(["q", *item]), " ".join(item[2:15]), " ".join(["a"] * 30)]
    items = [(1, " ".join(item)), (2, " ".join(["a"] * 20)), (3, " ".join(item[30:]))]
    got = {r.doc_id: ([tuple(m) for m in r.matches], r.longest_match) for r in decontaminate.contamination(frame(spark, docs), spark.createDataFrame(items, "item_id long, text string")).collect()}
    assert {d: m for d, (m, _) in got.items()} == brute_matches(docs, items)
    assert got[0] == ([("1", 1, 15), ("1", 18, 20), ("3", 28, 10)], 20) and got[2] == ([("1", 0, 13)], 13)


def test_contamination(spark):
    random.seed(6)
    vocabulary = ["Ab", "cd", "é", "9", "x_y", "z"]
    say = lambda n: random.choice([" ", "-", "\n"]).join(random.choice(vocabulary) for _ in range(n))
    items = [(k, say(n)) for k, n in enumerate([1, 5, 12, 13, 14, 30, 60])] + [(10, None), (11, "--"), (2, "only here")]
    docs = [None, "", "!!", *[say(n) for n in (1, 5, 13, 40, 200, 800)], say(300) + " " + items[5][1] + " " + say(300), "a b only here c", items[6][1]]
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = decontaminate.contamination(frame(spark, docs), bench)
    assert sorted(tuple(r)[:6] for r in got.collect()) == brute_contamination(docs, items)
    want = brute_matches(docs, items)
    assert {r.doc_id: [tuple(m) for m in r.matches] for r in got.collect()} == want and all(r.longest_match == max((m[2] for m in r.matches), default=0) for r in got.collect())
    blocks = [decontaminate.test_block(items[:4], 13), decontaminate.test_block(items[4:], 13)]
    assert sorted(r[:6] for r in decontaminate.judge(list(range(len(docs))), docs, blocks)) == brute_contamination(docs, items)
    clean = {r.doc_id for r in decontaminate.drop_contaminated(frame(spark, docs), bench).collect()}
    assert clean == {r[0] for r in brute_contamination(docs, items) if not r[5]}


@pytest.mark.parametrize(
    "call",
    [exact_dedup.exact_duplicates, exact_dedup.drop_exact_duplicates, near_join.similarity_components, near_join.drop_near_duplicates, repeats.remove_repeats],
)
def test_empty_tables_repeated_rows_and_null_keys(spark, call):
    assert call(frame(spark, [])).count() == 0
    rows = call(frame(spark, ["same text of a row here", "same text of a row here", None, "other text"], [5, 5, None, 7])).collect()
    assert {r.doc_id for r in rows} == {5, None, 7}


def test_word_hashes_ignore_piece_borders(monkeypatch):
    import numpy as np

    data = " ".join(f"w{n}" for n in range(2000)).encode()
    whole = bytewise.word_hashes(data)
    monkeypatch.setattr(bytewise, "PIECE", 64)
    cut = bytewise.word_hashes(data)
    assert np.array_equal(whole[0], cut[0]) and np.array_equal(whole[1], cut[1])
    assert zlib.crc32(b"") == 0
