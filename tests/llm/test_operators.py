"""The ten operators against plain versions, with nulls, empty and long texts, ties, repeated rows and empty tables."""

import hashlib
import re
import zlib

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from forestbalance.llm import config_packing as pack
from forestbalance.llm import covering_simhash as sim
from forestbalance.llm import exact_index, language_bloom, merge_kernel, piece_lattice, quality_forest, queries, rendezvous, secret_novelty, token_counts, url_boost, word_table

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, fp string, kept string, spans string, slot string"
WORDS = "the of and to in that is was for with as on be at by this had not are but from or have an they which one you were all her she there would their".split()


def prose(seed, n=80):
    r = np.random.default_rng(seed)
    return " ".join(f"{WORDS[i]}{j}" for i, j in zip(r.integers(0, len(WORDS), n), r.integers(0, 99, n)))


@pytest.fixture(scope="module")
def rows():
    long = prose(9, 30_000)
    key = "AKIA" + "Q7" * 10
    texts = [
        prose(1), prose(1), prose(1).replace(" ", "  "), prose(2), None, "", " \t\n", "word", "two words", long, long + " end",
        "password = 'hunter2secret' and " + key + " " + "ab12" * 8, "token: abc", "secret: token: longvalue1", "ſecret = longenough1",
        "Ünïcödé déjà vu <|endoftext|> İstanbul Σας 你好 \U0001f600", "credential zX9kQ2vB7mN4pL8rT1wY6uJ3 used", "a\x00b\x1cc\x85d\u2003e", "▁mark ▁▁x",
    ]
    out = [(i, t, "en", "s", len(t or ""), "x", "x", "x", "x") for i, t in enumerate(texts)]
    return out + [out[3], (None, prose(3), None, None, None, None, None, None, None)]


@pytest.fixture(scope="module")
def docs(spark, rows):
    return spark.createDataFrame(rows, SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def plain_print(text):
    low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    words = re.findall("[^\x20\x09-\x0d]+", low)
    if not words:
        return 0
    grams = [" ".join(words[i : i + 3]) for i in range(len(words) - 2)] if len(words) > 2 else [" ".join(words)]
    h = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_fingerprints_and_components(docs, rows, none):
    found = sim.near_duplicates(docs).collect()
    prints = {r[0]: plain_print(r[1]) for r in rows if r[0] is not None and len(r[1] or "") < 10_000}
    assert len(found) == len(rows)
    for r in found:
        if r["doc_id"] in prints:
            assert r["fp"] % 2**64 == prints[r["doc_id"]]
    got = {r["doc_id"]: (r["fp"] % 2**64, r["component_id"]) for r in found}
    ids = [i for i in got if i is not None]
    reach = {i: {i} for i in ids}
    for _ in ids:
        for i in ids:
            reach[i] |= {j for k in set(reach[i]) for j in ids if (got[k][0] ^ got[j][0]).bit_count() <= 3}
    assert all(got[i][1] == min(reach[i]) for i in ids)
    assert sim.near_duplicates(none).count() == 0


def test_every_pair_within_the_radius_shares_a_table():
    masks = sim.covering_masks(list(range(64)))
    r = np.random.default_rng(0)
    assert len(masks) == 15
    for _ in range(2000):
        d = sum(1 << int(b) for b in r.choice(64, 3, replace=False))
        assert any(not m & d for m in masks)


@pytest.mark.parametrize("spread", [3, 10, 64])
def test_dense_buckets_are_linked_like_all_pairs(spread):
    r = np.random.default_rng(spread)
    f = np.unique(np.bitwise_or.reduce(np.uint64(1) << r.integers(0, spread, (1500, 6)).astype(np.uint64), axis=1))
    u, v = sim.link_runs(f, np.zeros(len(f), np.int64), list(range(64)), 3, 64)
    near = np.bitwise_count(f[:, None] ^ f[None, :]) <= 3
    a, b = np.nonzero(near)
    want = sim._components(len(f), a, b)
    got = sim._components(len(f), np.searchsorted(f, u), np.searchsorted(f, v))
    assert (want == got).all() and (np.bitwise_count(u ^ v) <= 64).all() and len(u) < len(f)


def test_chains_of_components(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(100, 101), (7, 7)], "u long, v long")
    root = {r["v"]: r["root"] for r in sim.smallest_reachable(links).collect()}
    assert root == {i: 0 for i in range(1, 41)} | {101: 100}


PLAIN_KINDS = (
    ("assign", r"""(?:[pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY])["']?[ ]*[:=][ ]*["']?([a-zA-Z0-9+/_.=-]+)""", 6),
    ("access", r"(AKIA[0-9A-Z]+)", 20),
    ("hex", r"([0-9a-f]+)", 24),
)


def plain_secrets(text):
    """The contract read anew: counts, digest, and the base spans."""
    found = []
    for k, (_, pattern, least) in enumerate(PLAIN_KINDS):
        found += [(m.start(), k, m.end()) for m in re.finditer(pattern, text or "") if m.end(1) - m.start(1) >= least]
    joined = ",".join(f"{PLAIN_KINDS[k][0]}:{s}:{e}" for s, k, e in sorted(found))
    return (*(sum(k == i for _, i, _ in found) for k in range(3)), hashlib.sha256(joined.encode()).hexdigest()), [(s, e) for s, _, e in sorted(found)]


def plain_novel(text, base):
    """Novel spans, one character and one word at a time."""
    near, window, ratio, least = secret_novelty.NEAR, secret_novelty.WINDOW, secret_novelty.RATIO, secret_novelty.SHORT
    words, at = [], 0
    while m := secret_novelty.SENSITIVE.search(text, at):
        words.append(range(m.start(), m.end()))
        at = m.end()
    inside = {i for w in words for i in w}
    value = [c.isascii() and (c.isalnum() or c in "+/_=-") for c in text]
    out, i = [], 0
    while i < len(text):
        if not value[i]:
            i += 1
            continue
        j = i
        while j < len(text) and value[j]:
            j += 1
        touched = any(k in inside for k in range(i, j))
        close = touched or any(0 <= i - w.stop <= near or 0 <= w.start - j <= near for w in words)
        run, a = [], i
        for k in range(i, j + 1):
            if k == j or k in inside:
                if k > a:
                    run.append((a, k))
                a = k + 1
        for a, b in run if close and j - i >= least else []:
            if b - a < least:
                continue
            while a < b and text[a] in "=_-":
                a += 1
            if b - a < least or secret_novelty.like_words(text[a:b]) or secret_novelty.measured(text, a, b, window) < ratio:
                continue
            left = [k for k in range(a, b) if not any(s <= k < e for s, e in base)]
            out += [(k, next(m + 1 for m in range(k, b) if m + 1 not in left)) for k in left if k - 1 not in left]
        i = j
    return out


def test_secrets_equal_a_plain_reading(docs, rows):
    import random

    r = random.Random(5)
    key = lambda n: "".join(r.choices("abcXYZ0123456789+/", k=n))
    parts = ["secret", "token=", "Bearer ", "api_key", "AKIA", "password: ", " ", "\n", ".", "the cat", "x" * 70, "-----", "=", "private_key", "\u017fecret", "é"]
    texts = [t or "" for _, t, *_ in rows if len(t or "") < 5000]
    texts += ["".join(r.choice([*parts, key(r.randint(3, 40)), key(20)]) for _ in range(r.randint(1, 25))) for _ in range(400)]
    novel = 0
    for t in texts:
        got = secret_novelty.all_spans(t)
        digest, base = plain_secrets(t)
        assert [(s, e) for s, k, e in got if k != "novel"] == base
        assert sorted((s, e) for s, k, e in got if k == "novel") == sorted(plain_novel(t, base))
        novel += sum(k == "novel" for _, k, _ in got)
    assert novel > 100


def test_secrets(docs, rows, none):
    found = {r["doc_id"]: r for r in secret_novelty.digest_columns(secret_novelty.find_secrets(docs)).collect()}
    for i, t, *_ in rows:
        assert (found[i]["n_assign"], found[i]["n_access"], found[i]["n_hex"], found[i]["base_sha256"]) == plain_secrets(t)[0]
    assert found[16]["n_novel"] == 1 and found[0]["n_novel"] == 0
    assert "".join(found[4]["spans"]) == "" and found[4]["base_sha256"] == hashlib.sha256(b"").hexdigest()
    clean = {r["doc_id"]: r["text"] for r in secret_novelty.redact_secrets(docs).collect()}
    assert clean[4] is None and clean[0] == rows[0][1] and "hunter2" not in clean[11] and "AKIA" not in clean[11]
    assert secret_novelty.redact_secrets(docs).columns == docs.columns and secret_novelty.find_secrets(none).count() == 0


def test_identifiers_are_less_novel_than_keys():
    around = "let client_secret_value = get_client_secret_value() "
    assert secret_novelty.marginal_ratio("client_secret_value", around) < 0.5 < secret_novelty.marginal_ratio("zX9kQ2vB7mN4pL8rT1wY6uJ3", around)


def test_token_counts(docs, rows, none):
    path = queries.tokenizer_path("byte_bpe_50k.json")
    library = token_counts.open_tokenizer(path)
    found = {r["doc_id"]: r for r in token_counts.count_tokens(docs, path, most_frequent=20, held=30).collect()}
    for i, t, *_ in rows:
        n = len(library.encode(t or "", add_special_tokens=False).ids)
        assert (found[i]["n_bytes"], found[i]["n_tokens"], found[i]["over_limit"]) == (len((t or "").encode()), n, n > 1024)
    assert token_counts.count_tokens(none, path).count() == 0


def plain_repeats(words):
    grams = [tuple(words[i : i + 3]) for i in range(len(words) - 2)]
    hit = set()
    for i, g in enumerate(grams):
        if grams.count(g) > 1:
            hit |= {i, i + 1, i + 2}
    return len(hit)


def test_quality(spark, docs, rows, none):
    labels = spark.createDataFrame([(i, 1) for i in range(11)] + [(11, 0), (11, 5), (None, 1)], "doc_id long, quality int")
    found = {r["doc_id"]: r for r in quality_forest.judge_quality(docs, labels).collect()}
    for i, t, *_ in rows:
        words = re.findall("[^\x20\x09-\x0d]+", t or "")
        if len(words) < 1000:
            lines = [x for x in (t or "").split("\n") if re.search("[^\x20\x09-\x0d]", x)]
            want = (len(words), sum(map(len, words)), len(re.findall("[#*$%&|<>]", t or "")), len(lines) - len(set(lines)), plain_repeats(words))
            assert tuple(found[i][c] for c in quality_forest.BASE) == want
            assert found[i]["base_failed"] == (len(words) < 50 or 100 * want[4] > 50 * len(words))
        assert not (found[i]["kept"] and found[i]["base_failed"])
    assert found[0]["kept"] and found[9]["kept"]
    assert quality_forest.judge_quality(none, labels.limit(0)).count() == 0


def test_forest_isolates_what_good_rows_never_show():
    r = np.random.default_rng(1)
    good = np.concatenate([np.zeros((500, 4)), r.uniform(0, 0.2, (100, 4))])
    bad = np.zeros((50, 4))
    bad[:, 2] = 1.0
    f = quality_forest.IsolationForest().fit(good)
    table = np.concatenate([good, bad])
    is_good = np.arange(len(table)) < 600
    edge = quality_forest.calibrate(f.score(table), is_good)
    assert (f.score(bad) > edge).all() and (f.score(good) <= edge).mean() >= 0.995
    assert quality_forest.calibrate(np.array([]), np.array([], bool)) == 2.0


def test_base_counts_of_repeats():
    w = [b"a", b"b", b"c", b"x", b"a", b"b", b"c", b"b", b"c"]
    assert quality_forest.base_counts("a b c", w)[4] == plain_repeats(w) == 6


def test_exact_index(spark, docs, rows, none):
    index = exact_index.DigestIndex(spark, buckets=4)
    found = index.ingest(docs).collect()
    norm = lambda t: re.sub("[\x20\x09-\x0d]+", " ", t or "")
    for r in found:
        own = next(t for i, t, *_ in rows if i == r["doc_id"])
        same = [i for i, t, *_ in rows if norm(t) == norm(own)]
        assert r["text_sha256"] == hashlib.sha256(norm(own).encode()).hexdigest()
        assert r["group_size"] == len(same) and r["keep_id"] == min((i for i in same if i is not None), default=None)
    assert sum(r["kept"] for r in found) == len({norm(t) for _, t, *_ in rows})
    again = index.ingest(docs)
    assert not any(r["kept"] for r in again.collect())
    new = index.ingest(spark.createDataFrame([(500, prose(77)), (501, prose(1))], "doc_id long, text string")).orderBy("doc_id").collect()
    assert [(r["kept"], r["keep_id"]) for r in new] == [(True, 500), (False, 0)]
    assert index.ingest(none).count() == 0
    index.drop()


def test_index_outlives_its_session_by_path(spark, tmp_path):
    one = exact_index.DigestIndex(spark, buckets=4, path=f"{tmp_path}/index")
    one.ingest(spark.createDataFrame([(1, "x y")], "doc_id long, text string"))
    spark.sql(f"DROP TABLE {one.name}")
    two = exact_index.DigestIndex(spark, buckets=4, path=f"{tmp_path}/index")
    assert [r["kept"] for r in two.ingest(spark.createDataFrame([(2, "x  y")], "doc_id long, text string")).collect()] == [False]
    two.drop()


def test_urls(spark):
    urls = ["HTTP://A.Example.COM/en/71?x#y", "https://example.com/en/8", "http://notexample.com/en/7", "no scheme", None, "", "ftp://net/de/", "x://a.example.net/de/80", "http://b.org", "http://b.org/es/1?q=/x", "http://com/en", "a://b://c/d", "http://h?p=/en/", "http://h\n/x"]
    pages = spark.createDataFrame([(i, u, "h") for i, u in enumerate(urls)], "page_id long, url string, host string")
    found = {r["page_id"]: r for r in url_boost.judge_urls(pages, trees=2).collect()}
    for i, u in enumerate(urls):
        host = path = ""
        if u and "://" in u:
            rest = u.split("://", 1)[1]
            host = re.split("[/?#]", rest)[0]
            path = re.split("[?#]", rest[len(host) :])[0]
            host = "".join(c.lower() if c.isascii() else c for c in host)
        fits = [(v, r) for v, r in url_boost.RULES if (host == r.split("/")[0] or host.endswith("." + r.split("/")[0])) and path.startswith(r[r.index("/") :])]
        best = max(fits, key=lambda f: len(f[1]), default=None)
        assert (found[i]["host"], found[i]["path"], found[i]["rule"]) == (host, path, best and best[1])
        assert found[i]["verdict"] == best[0] if best else found[i]["verdict"] in ("allow", "block")
    assert url_boost.judge_urls(pages.limit(0)).count() == 0


def test_url_rules_of_the_contract(spark):
    urls = {"http://a.net/de/1": "allow", "ftp://net/de/": "allow", "http://example.net/de/8": "block", "http://example.net/de/7": "allow", "http://b.com/en/1": "block", "http://example.com/en/7": "allow", "http://c.org/es/": "block"}
    pages = spark.createDataFrame([(i, u) for i, u in enumerate(urls)], "page_id long, url string")
    found = {r["page_id"]: r["verdict"] for r in url_boost.judge_urls(pages, trees=1).collect()}
    assert [found[i] for i in range(len(urls))] == list(urls.values())


def test_boosted_trees_learn_a_rule(spark):
    rows = spark.range(400).select(*(F.pmod(F.xxhash64("id", F.lit(k)), F.lit(100)).cast("double").alias(f) for k, f in enumerate(url_boost.FEATURES)))
    rows = rows.withColumn("bad", (F.col("depth") > 60).cast("int")).withColumn("n", F.lit(1))
    model = url_boost.boost(rows, trees=4)
    hit = rows.withColumn("m", model.margin()).agg(F.avg(((F.col("m") > 0) == (F.col("bad") == 1)).cast("double"))).first()[0]
    assert hit > 0.9
    row = rows.first().asDict()
    assert model.value(row) == pytest.approx(rows.limit(1).select(model.margin().alias("m")).first()["m"])


def test_packing(docs, rows, none):
    path = queries.tokenizer_path("word_bpe_49k.json")
    library = token_counts.open_tokenizer(path)
    found = pack.pack_documents(docs, path).collect()
    want = []
    for i, t, *_ in rows:
        ids = np.array(library.encode(t or "", add_special_tokens=False).ids + [0], "<u4")
        want += [(i, k, at, len(ids[at : at + 2048]), zlib.crc32(ids[at : at + 2048].tobytes())) for k, at in enumerate(range(0, len(ids), 2048))]
    key = lambda r: tuple(-1 if x is None else x for x in r)
    assert sorted(map(key, (tuple(r)[:5] for r in found))) == sorted(map(key, want))
    bins = {}
    for r in found:
        bins.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for own in bins.values():
        at = 0
        for offset, length in sorted(own):
            assert offset == at
            at += length
        assert at <= 2048
    assert pack.pack_documents(none, path).count() == 0


@pytest.mark.parametrize("capacity,sizes", [(10, {6: 3, 4: 3}), (10, {7: 5}), (100, {51: 40, 49: 40, 1: 7}), (64, {k: k % 5 + 1 for k in range(1, 65)}), (10, {10: 1000, 1: 5})])
def test_plan_fills_every_slot_once_and_few_sequences(capacity, sizes):
    runs, used = pack.plan_packing(sizes, capacity)
    slots, room = {}, {}
    for length, first, many, seq, offset in runs.tolist():
        for k in range(many):
            slots.setdefault(length, []).append(first + k)
            room.setdefault(seq + k, []).append((offset, length))
    assert {n: sorted(s) for n, s in slots.items()} == {n: list(range(k)) for n, k in sizes.items()}
    for own in room.values():
        at = 0
        for offset, length in sorted(own):
            assert offset == at
            at += length
        assert at <= capacity
    least = max(-(-sum(n * k for n, k in sizes.items()) // capacity), sum(k for n, k in sizes.items() if 2 * n > capacity))
    assert len(room) == used <= least * 1.05 + 1


def test_language(spark, none):
    r = np.random.default_rng(5)
    kinds = {"aa": ["lorem", "ipsum", "dolor"], "bb": ["schnee", "wasser", "über"]}
    rows = [(i, " ".join(r.choice(kinds[x], 12)), x) for i, x in enumerate(r.choice(["aa", "bb"], 120))]
    rows += [(900, None, "aa"), (901, "123 !!", "bb"), (902, "É", None), (903, "wasser über", None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    found = {x["doc_id"]: x for x in language_bloom.identify_languages(docs).collect()}
    assert all(found[i]["held_out"] == (zlib.crc32(str(i).encode()) % 5 == 0) for i, *_ in rows)
    assert all(found[i]["lang_pred"] == x for i, _, x in rows[:120]) and found[903]["lang_pred"] == "bb"
    assert found[900]["lang_pred"] == found[901]["lang_pred"] == "und" and 0 <= found[903]["score"] <= 1
    assert language_bloom.identify_languages(none).count() == 0


@pytest.mark.parametrize("many", [3, 8, 9, 70, 130])
def test_bloom_slices_hold_all_languages_of_a_gram(many):
    r = np.random.default_rng(many)
    keys = np.repeat(r.integers(0, 2**63, 500).astype(np.uint64), 2)
    of = r.integers(0, many, 1000)
    f = language_bloom.LanguageFilter.build([f"l{k:03}" for k in range(many)], keys, of)
    sets = f.containing(keys)
    assert all(f._bit(sets, k)[of == k].all() for k in range(many))
    other = f.containing(r.integers(0, 2**63, 5000).astype(np.uint64))
    assert np.mean([f._bit(other, k).mean() for k in range(many)]) == pytest.approx(f.false.mean(), abs=0.01) and f.false.mean() < 0.1


def test_languages_beyond_64_are_told_apart(spark):
    r = np.random.default_rng(1)
    kinds = {f"l{k:02}": ["".join(chr(c) for c in r.integers(0x100 + 6 * k, 0x106 + 6 * k, 5)) for _ in range(4)] for k in range(70)}
    rows = [(40 * k + j, " ".join(r.choice(words, 12)), x) for k, (x, words) in enumerate(kinds.items()) for j in range(12)]
    rows += [rows[0]] * 3 + [(None, "x" * 10_000, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    found = language_bloom.identify_languages(docs).collect()
    want = {i: x for i, _, x in rows}
    assert len(found) == len(rows) and sum(f["lang_pred"] == want[f["doc_id"]] for f in found) >= 0.99 * len(rows) - 1


def test_languages_against_exact_sets(spark):
    """lang_pred by plain sets of n-grams instead of the filter, learned from the same rows."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text", "lang")
    rows = docs.collect()
    grams = lambda t: language_bloom.gram_keys(t or "").tolist()
    times = {}
    for r in rows:
        if r["lang"] is not None and zlib.crc32(str(r["doc_id"]).encode()) % 5:
            own = times.setdefault(r["lang"], {})
            for g in grams(r["text"]):
                own[g] = own.get(g, 0) + 1
    held = {x: {g for g, n in own.items() if n >= 3} for x, own in sorted(times.items())}
    want = {}
    for r in rows:
        g = grams(r["text"])
        hits = {x: sum(map(own.__contains__, g)) for x, own in held.items()}
        want[r["doc_id"]] = max(hits, key=lambda x: (hits[x], -sorted(held).index(x))) if g else "und"
    found = {r["doc_id"]: r for r in language_bloom.identify_languages(docs).collect()}
    assert sum(found[i]["lang_pred"] == x for i, x in want.items()) >= 0.995 * len(want)
    out = [r for r in rows if found[r["doc_id"]]["held_out"] and r["lang"] and found[r["doc_id"]]["lang_pred"] != "und"]
    assert sum(found[r["doc_id"]]["lang_pred"] == r["lang"] for r in out) >= 0.98 * len(out)


def test_pieces(docs, rows, none):
    path = queries.tokenizer_path("piece_bpe_32k.model")
    own = piece_lattice.Encoder(path, 3, remembered=20)
    for t in ("the cat", " a  b\n\nc  ", "ça va 你好 \U0001f600", "", "x"):
        (score, ids), *more = own([t])[0]
        assert own.lattice.decode(ids.tolist()) == t
        assert all(a >= b for a, b in zip([score, *(s for s, _ in more)], [s for s, _ in more]))
        assert all(own.lattice.decode(i.tolist()) == t for _, i in more)
    found = {r["doc_id"]: r for r in piece_lattice.encoding_digest(docs, path).collect()}
    assert all(found[i]["round_trip"] == ("▁" not in (t or "")) for i, t, *_ in rows)
    back = piece_lattice.decode_pieces(piece_lattice.encode_pieces(docs, path).select("doc_id", F.col("segmentations")[0]["ids"].alias("ids")), path)
    assert {r["doc_id"]: r["decoded"] for r in back.collect()}[8] == "two words"
    assert piece_lattice.encoding_digest(none, path).count() == 0


def test_n_best_equals_all_segmentations():
    own = piece_lattice.PieceLattice(queries.tokenizer_path("piece_bpe_32k.model"))

    def every(w, i=0):
        if i == len(w):
            yield 0.0, ()
            return
        for j in range(i + 1, len(w) + 1):
            if hit := own.pieces.get(w[i:j]):
                yield from ((s + hit[1], (hit[0], *ids)) for s, ids in every(w, j))
        if w[i] not in own.letters:
            data = tuple(own.bytes[b] for b in w[i].encode())
            yield from ((s + own.byte_score * len(data), (*data, *ids)) for s, ids in every(w, i + 1))

    for w in ("▁the", "▁tions", "▁ça", "▁\U0001f600x", "▁▁on"):
        want = sorted((s for s, _ in every(w)), reverse=True)
        got = own.n_best(w, 6)
        assert [s for s, _ in got] == pytest.approx(want[:6]) and len({i for _, i in got}) == len(got)
        assert own.n_best(w, 1)[0][0] == pytest.approx(want[0])


def test_best_sums():
    r = np.random.default_rng(3)
    losses = [(i, [0.0, *np.sort(r.uniform(0, 9, 2))]) for i in range(4)]
    want = sorted(sum(x) for x in __import__("itertools").product(*(own for _, own in losses)))[:5]
    assert [s for s, _ in piece_lattice.best_sums(losses, 5)] == pytest.approx(want)


def test_shards(spark, docs, rows, none):
    found = rendezvous.shard_records(docs, [1.0] * 16, [1.0] * 17).collect()
    assert len(found) == len(rows)
    for r in found:
        t = next(t for i, t, *_ in rows if i == r["doc_id"])
        assert (r["size"], r["text_crc32"]) == (len((t or "").encode()) + 1, zlib.crc32((t or "").encode()))
        assert r["grown_shard"] in (r["shard"], 16)
    for k in {r["shard"] for r in found}:
        assert sorted(r["slot"] for r in found if r["shard"] == k) == list(range(sum(r["shard"] == k for r in found)))
    many = rendezvous.shard_records(spark.range(20_000).select(F.col("id").alias("doc_id"), F.lit("t").alias("text")), [1.0, 2.0, 1.0]).groupBy("shard").count().collect()
    share = {r["shard"]: r["count"] / 20_000 for r in many}
    assert share[1] == pytest.approx(0.5, abs=0.02)
    assert rendezvous.shard_records(none, [1.0]).count() == 0


def test_pipeline_stages(spark, sf, docs, none):
    import corpus_pipeline

    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_rules", "exact_dedup", "near_dedup", "secret_scan", "best_fit_packing"]
    kept = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before, kept = kept.count(), stage(spark, kept, sf)
        assert kept.columns == docs.columns and kept.count() <= before, name
    assert corpus_pipeline.STAGES[-1][1](spark, kept, sf).count() > 0
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, none, sf).count() == 0
    left = {r["doc_id"] for r in kept.collect()}
    assert 0 in left and not left & {1, 2, 4, 5} and ({9, 10} & left)


def test_packing_words_whose_lower_case_leaves_latin():
    own = pack.WordEncoder(queries.tokenizer_path("word_bpe_49k.json"))
    texts = [f"a{chr(c)}b {chr(c)} x{chr(c)}, end." for c in range(0xA1, 0x250)]
    assert own(texts) == own._library(texts)
    # Every byte that UTF-8 uses has a name.
    names = merge_kernel.byte_names()
    used = [c for c in range(0x110000) if not 0xD800 <= c < 0xE000]
    assert all(names[b] for b in set("".join(map(chr, used)).encode()))


def _grams(text):
    words = (text or "").lower().split()
    return {tuple(words[k : k + 5]) for k in range(max(1, len(words) - 4))} if words else set()


def _edited(seed, n, edits):
    r = np.random.default_rng(seed)
    words = prose(seed, n).split()
    for at in r.choice(n, edits, replace=False):
        words[at] = f"new{r.integers(1 << 30)}"
    return " ".join(words)


def _components(texts):
    sets, top = [_grams(t) for t in texts], list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            if sets[i] == sets[j] or 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j]):
                a, b = top[i], top[j]
                top = [min(a, b) if t in (a, b) else t for t in top]
    return top


def test_near_copies_are_proposed_by_fingerprints_too(spark):
    from forestbalance.llm import near_copies

    rows = [(b"a", 0, [1]), (b"b", 0b111, [2]), (b"c", 0b111, [3]), (b"d", -1, [4]), (b"e", 0x0FF0, [4]), (b"f", 0x5555, [5])]
    found = {tuple(map(bytes, r)) for r in near_copies.proposals(spark.createDataFrame(rows, "cls binary, fp long, bands array<long>")).collect()}
    assert {frozenset(p) for p in found} == {frozenset(p) for p in ((b"a", b"b"), (b"b", b"c"), (b"d", b"e"))}


def test_pipeline_removes_near_copies_at_similarity_0_8(spark):
    import corpus_pipeline

    # Single copies with 1 to 14 edited words of 250: similarities from 0.98 to 0.6.
    texts = [t for seed in range(60) for t in (prose(100 + seed, 250), _edited(100 + seed, 250, 1 + seed % 14))]
    texts += [None, "", "two words", "Two  words", "other words"]
    want = _components(texts)
    assert sum(w != k for k, w in enumerate(want)) > 20
    rows = spark.createDataFrame([(k, t, "en", "s", 0, "", "", "", "") for k, t in enumerate(texts)], SCHEMA)
    kept = {r["doc_id"] for r in corpus_pipeline.near_dedup(spark, rows.repartition(3), "").collect()}
    assert kept == set(want)


def test_links_inside_candidate_groups_are_exact():
    from forestbalance.llm import near_copies

    r = np.random.default_rng(3)
    for size in (8, 30, 60):
        base = r.integers(0, 1 << 60, size)
        sets, at = [], base.copy()
        for k in range(120):
            if k % 10 == 0:
                at = base.copy()
            at = at.copy()
            at[r.integers(0, size, max(1, size // 9))] = r.integers(0, 1 << 60, max(1, size // 9))
            sets.append(np.unique(at.astype(np.uint64)))
        top = list(range(len(sets)))
        for i in range(len(sets)):
            for j in range(i):
                if 5 * len(np.intersect1d(sets[i], sets[j])) >= 4 * len(np.union1d(sets[i], sets[j])):
                    a, b = top[i], top[j]
                    top = [min(a, b) if t in (a, b) else t for t in top]
        assert near_copies.linked(sets).tolist() == top


def test_secrets_of_every_length_and_alphabet():
    import random
    import string

    r = random.Random(11)
    low, up, dig = string.ascii_lowercase, string.ascii_uppercase, string.digits
    for alphabet in (dig + "ABCDEF", up + "234567", low + dig, low + up + dig, low + up, dig):
        for size in (16, 32, 64, 96, 200, 400, 1000)[2 * (alphabet == low + up) :]:
            for _ in range(10):
                key = "".join(r.choices(alphabet, k=size))
                text = f"send it as Bearer {key} with the call"
                spans = secret_novelty.all_spans(text)
                assert secret_novelty.redact(text, spans) == "send it as Bearer [SECRET] with the call", key
    for word in ("characteristically", "Verantwortungsbewusstsein", "getUserAuthenticationManager", "com/some/longer/path"):
        assert not secret_novelty.all_spans(f"the secret is {word} in prose")
    assert secret_novelty.all_spans("Bearer kQzXvWpLrTbNmHdY")
    # Also before the word, and base spans are measured like the rest.
    assert [k for _, k, _ in secret_novelty.all_spans("use zX9kQ2vB7mN4pL8rT1wY6uJ3 as the credential")] == ["novel"]
    assert [x > 0.75 for *_, x in secret_novelty.scored_spans("token=zX9kQ2vB7mN4pL8rT1wY6uJ3 password=password_here")] == [True, False]
    # The rest of a value around a base span is reported too.
    key = "".join(r.choices(low + up + dig, k=30)) + "AKIA" + "Q7" * 10 + "x" + "".join(r.choices(low + dig, k=9))
    found = secret_novelty.all_spans("credential " + key)
    assert [k for _, k, _ in found] == ["novel", "access", "novel"] and found[-1][2] == 11 + len(key)


def test_a_new_index_is_joined_like_an_old_one(spark, docs, monkeypatch):
    read, rows = [], exact_index.DigestIndex.rows
    monkeypatch.setattr(exact_index.DigestIndex, "rows", lambda self: (read.append(1), rows(self))[1])
    index = exact_index.DigestIndex(spark)
    assert index.ingest(docs).count() == docs.count() and read
    index.drop()


@pytest.mark.parametrize("name", ["word_bpe_49k.json", "byte_bpe_50k.json"])
def test_merging_many_words_equals_the_library(name):
    library = token_counts.open_tokenizer(queries.tokenizer_path(name))
    r = np.random.default_rng(4)
    words = ["a", "aaaa", "aaaaaaaaa", "banana", "mississippi", "x" * 65, "é" * 40, "déjà", "straße", "ᚠᛇᚻ", "你好", "\U0001f600"]
    words += ["".join(r.choice(list("aeinrsté"), r.integers(1, 70))) for _ in range(3000)]
    got = merge_kernel.Merger(library).pieces([w.encode() for w in words])
    want = [np.array([t.id for t in library.model.tokenize(library.pre_tokenizer.pre_tokenize_str(w)[0][0])], "<u4").tobytes() for w in words]
    assert got == want and merge_kernel.Merger(library).pieces([]) == []


def test_pre_tokens_are_the_librarys(spark, docs, none):
    path = queries.tokenizer_path("byte_bpe_50k.json")
    split = token_counts.PreTokens(path)
    for t in ("it's  a\n\n test, isn't 12½ it ", "“curly” – dash… naïve", "привет, мир! 你好\u3000x", "", "  ", "a\x00b\x1cc\x85d\u2003e"):
        assert split(t) == (split.library(t), 0)
    assert split("a<|endoftext|>b <|endoftext|>") == (["a", "b", " "], 2)
    words = token_counts.count_dictionary(docs.select("text"), path, held=25).collect()
    assert len({w["pre"] for w in words}) == len(words) and {w["pre"]: w["n"] for w in words}[" words"] == 1
    library = split.tokenizer
    assert all(w["pieces"] == len(library.encode(w["pre"], add_special_tokens=False).ids) for w in words[:500])
    assert token_counts.count_dictionary(none.select("text"), path).count() == 0
    # The dictionary is met by a join for all but the frequent entries.
    plan = token_counts.count_tokens(docs, path, carry=("doc_id",), most_frequent=3)._jdf.queryExecution().optimizedPlan().toString()
    assert "Join LeftOuter" in plan and "MapInArrow" in plan


def test_the_word_table_tells_words_apart_and_forgets():
    r = np.random.default_rng(8)
    table = word_table.WordTable(lambda words: (np.frombuffer(b"".join(words), np.uint8).astype(np.int32), np.array([len(w) for w in words]), {"size": np.array([len(w) for w in words])}), 500)
    for _ in range(6):
        texts = [b" ".join(bytes(r.choice(list(b"ab\xc3\xa9.\x00"), r.integers(1, 40 if k % 3 else 4)).tolist()) for _ in range(r.integers(0, 60))) for k in range(30)]
        texts += [b"", b"   ", b"  a  "]
        words = word_table.Words(texts, word_table.kinds(b" "))
        rows = table.look_up(words)
        flat = table.ids(rows).astype(np.uint8).tobytes()
        assert flat == b"".join(t.replace(b" ", b"") for t in texts)
        assert [b - a for a, b in zip(words.begin, words.begin[1:])] == [len(t.split()) for t in texts]
        assert table.columns["size"][rows].tolist() == words.size.tolist()
    by_kind = word_table.Words([b"ab12, c!", b"9"], word_table.kinds(b" ", b"0123456789", b",!"))
    assert by_kind.bytes(np.arange(len(by_kind.start))) == [b"ab", b"12", b",", b"c", b"!", b"9"]


def test_forward_pass_of_many_chunks_equals_the_search():
    own = piece_lattice.PieceLattice(queries.tokenizer_path("piece_bpe_32k.model"))
    r = np.random.default_rng(6)
    chunks = ["▁", "▁▁▁", "▁a", "▁▁the", "▁" + "abc" * 30, "▁你好\U0001f600x", "▁\n\n", "▁ça"]
    chunks += ["▁" + "".join(r.choice(list("aeionrsthdé你"), r.integers(1, 40))) for _ in range(400)]
    ids, counts, found = own.best_of(chunks)
    ends = np.append(0, np.cumsum(counts))
    for k, c in enumerate(chunks):
        best = own.n_best(c, 2)
        assert tuple(ids[ends[k] : ends[k + 1]].tolist()) == own.n_best(c, 1)[0][1]
        assert found["score"][k] == pytest.approx(best[0][0])
        assert found["loss"][k] == (pytest.approx(best[0][0] - best[1][0]) if len(best) > 1 else np.inf)


def test_a_batch_that_failed_half_way_is_repeated(spark, docs):
    one = exact_index.DigestIndex(spark, buckets=4)
    one.ingest(spark.createDataFrame([(3, prose(1)), (700, "other")], "doc_id long, text string"), batch="first")
    whole = sorted(map(tuple, one.ingest(docs, batch="second").collect()), key=str)
    held = one.rows().count()
    # Again with all digests there, then with some lost: the same result, and the index as it was.
    assert sorted(map(tuple, one.ingest(docs, batch="second").collect()), key=str) == whole and one.rows().count() == held
    two = exact_index.DigestIndex(spark, buckets=4)
    part = one.rows().filter("batch = 'first' or crc32(digest) % 2 = 0").collect()
    spark.createDataFrame(part, one.rows().schema).repartition(4, "digest").sortWithinPartitions("digest").write.insertInto(two.name)
    assert two.rows().count() < held
    assert sorted(map(tuple, two.ingest(docs, batch="second").collect()), key=str) == whole and two.rows().count() == held
    one.drop(), two.drop()


def test_quality_scores_equal_a_walk_of_each_tree():
    r = np.random.default_rng(2)
    table = np.round(r.uniform(0, 1, (300, 9)) ** 3, 2)
    f = quality_forest.IsolationForest(20, 64).fit(table[:200])

    def depth(tree, row):
        feature, cut, left, value = tree
        at = 0
        while feature[at] >= 0:
            at = left[at] + int(row[feature[at]] > cut[at])
        return value[at]

    want = [2 ** (-sum(depth(t, row) for t in f.grown) / len(f.grown) / f.norm) for row in table]
    assert f.score(table) == pytest.approx(want)


def test_quality_of_labelled_documents_held_out(spark):
    """Calibrated on four fifths of the labels, judged on the rest."""
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet("/root/testdata/sf0.1/labels.parquet").dropDuplicates(["doc_id"])
    out = F.pmod(F.xxhash64("doc_id"), F.lit(5)) == 0
    rows = quality_forest.judge_quality(docs.join(labels.select("doc_id"), "doc_id", "left_semi"), labels.filter(~out), carry=("doc_id",))
    judged = rows.join(labels.filter(out), "doc_id").filter("not base_failed").groupBy("quality").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("kept").cast("int")).alias("kept")).collect()
    share = {r["quality"]: r["kept"] / r["n"] for r in judged}
    assert share[1] >= 0.98 and share[0] <= 0.05


def test_forest_and_threshold_come_from_all_rows(spark):
    r = np.random.default_rng(3)
    width = len(quality_forest.SHAPE)
    table = np.round(r.random((9_000, width)) ** 6, 3)
    df = spark.createDataFrame(table.tolist(), list(quality_forest.SHAPE)).repartition(5)
    wide, plain = quality_forest.IsolationForest(8).fit_all(df), quality_forest.IsolationForest(8).fit(table)
    assert all(np.array_equal(a, b) for s, t in zip(wide.grown, plain.grown) for a, b in zip(s, t))
    # Each leaf's depth follows from how many of all rows it holds.
    for tree, held in zip(plain.grown, plain.leaf_counts(table, np.ones(9_000))):
        assert held.sum() == 9_000 and (held[(tree[0] < 0) & (tree[3] == np.floor(tree[3]))] * 512 / 9_000 < 2).all()
    scores, good = np.round(r.random(30_000), 3), r.random(30_000) < 0.9
    scores = np.where(good, scores * 0.9, scores)
    rows = spark.createDataFrame([(float(s), bool(g), 1) for s, g in zip(scores, good)], "score double, good boolean, n long")
    assert quality_forest.calibrate_all(rows) == quality_forest.calibrate(scores, good) < 1
    assert quality_forest.calibrate_all(rows.filter("good")) == quality_forest.calibrate_all(rows.limit(0)) == 2.0


def test_urls_held_out(spark):
    pages = spark.read.parquet("/root/testdata/sf0.1/pages.parquet")
    # Both classes weigh the same in learning, so their shares of right verdicts count alike.
    found = {r["bad"]: r["right"] / r["n"] for r in url_boost.held_out_accuracy(pages).collect()}
    assert found.keys() == {0, 1} and sum(found.values()) / 2 >= 0.55, found


def test_url_copies_and_odd_rows(spark):
    schema = "page_id long, url string, html string"
    rows = [(1, "http://a.com/en/1", ""), (1, "http://a.com/en/1", ""), (None, "http://b.net/x", ""), (None, "http://b.net/x", ""), (2, "http://c.org/" + "y" * 50_000 + "?a=1&b=2", ""), (3, "http://q.example.com/en/77", "")]
    found = url_boost.judge_urls(spark.createDataFrame(rows + [(4, "http://hot.com/en/9", "")] * 500, schema), trees=1).collect()
    assert len(found) == 506 and len({tuple(r) for r in found}) == 5
    assert max(len(r["path"]) for r in found) == 50_001


def test_every_record_goes_to_its_highest_draw(spark, docs, rows):
    import math

    weights, grown = [1.0, 2.0, 0.0, 0.5], [1.0, 2.0, 0.0, 0.5, 1.5]

    def best(i, w):
        key = "null" if i is None else str(i)
        draw = [(int(hashlib.md5(f"{key}/{k}".encode()).hexdigest()[:13], 16) + 0.5) / 2**52 for k in range(len(w))]
        return max((x / -math.log(u), -k) for k, (x, u) in enumerate(zip(w, draw)) if x)[1] * -1

    for r in rendezvous.shard_records(docs, weights, grown).collect():
        assert (r["shard"], r["grown_shard"]) == (best(r["doc_id"], weights), best(r["doc_id"], grown))
        assert r["grown_shard"] in (r["shard"], 4)


def test_repeated_ids_in_the_pipeline(spark):
    import corpus_pipeline

    a, b, c = prose(1, 250), prose(2, 250), prose(3, 250)
    texts = [(1, a), (1, b), (2, a), (2, c), (2, c), (3, c + " more words"), (None, b), (None, "x y"), (None, "x  y"), (4, b)]
    docs = spark.createDataFrame([(i, t, "en", "s", 0, "", "", "", "") for i, t in texts], SCHEMA)
    found = corpus_pipeline.exact_dedup(spark, docs, "")
    assert found.columns == docs.columns
    assert sorted(((r["doc_id"] or 0), r["text"].replace("  ", " ")[:9]) for r in found.collect()) == sorted([(1, a[:9]), (1, b[:9]), (2, c[:9]), (3, c[:9]), (0, "x y")])
    left = corpus_pipeline.near_dedup(spark, docs, "").collect()
    # The class of c and its near copy keeps id 2; of the rows that repeat it, one.
    assert sorted(((r["doc_id"] or 0), r["text"][:2]) for r in left) == sorted([(1, a[:2]), (1, b[:2]), (2, c[:2]), (0, "x ")])
