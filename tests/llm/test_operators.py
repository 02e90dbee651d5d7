"""The operators against brute-force versions, on edge cases and on the smallest tables."""

import base64
import hashlib
import math
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from graphloom.llm import langid, linededup, mixing, neighbours, pieces, quality, simhash, substring, tokens, warc
from graphloom.llm.components import components

SF = "/root/testdata/sf0.001"
WORD = re.compile("[^\x20\x09-\x0d]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, h long, id long, ids string"


def rnd_text(rng, n, vocabulary=40):
    return " ".join(f"w{rng.integers(vocabulary)}" for _ in range(n))


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and very long texts, ties, repeated rows, strange characters, columns with clashing names."""
    rng = np.random.default_rng(3)
    long_text, shared = rnd_text(rng, 20000, 500), rnd_text(rng, 60)
    texts = [None, "", "   \n\t ", "one", "Two words", "a b c", "A B C", "é ß \x0b \x1c x", "#*$%&|<> !!", shared, shared.upper(), shared + " tail", "pre " + shared, long_text, long_text, long_text + " end", "x\ny\nx\n\nx", "na me   z", "<|endoftext|> it's 1234", "▁ ▁▁ a"]
    texts += [rnd_text(rng, int(n)) for n in rng.integers(1, 200, 40)]
    rows = [(i, t, None if i % 7 == 0 else ("en", "de")[i % 2], None if i % 11 == 0 else f"s{i % 3}", len(t or ""), 1, 2, "z") for i, t in enumerate(texts)]
    rows += [rows[9], rows[13], rows[0]]  # repeated rows
    return spark.createDataFrame(rows, SCHEMA).repartition(4).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


def texts_of(df):
    return [(r["doc_id"], r["text"]) for r in df.select("doc_id", "text").collect()]


# ---- 1 ------------------------------------------------------------------------------------------


def brute_targets(sizes):
    order = sorted(sizes, key=lambda s: (s is None, (s or "").encode()))
    w = {s: (3, 1, 2)[i % 3] for i, s in enumerate(order)}
    goal, full = 1.5 * sum(sizes.values()), set()
    while True:
        left = goal - sum(2 * sizes[s] for s in full)
        open_w = sum(w[s] for s in order if s not in full)
        rate = left / open_w if open_w else 0
        more = {s for s in order if s not in full and w[s] * rate >= 2 * sizes[s]}
        if not more:
            return {s: 2.0 * sizes[s] if s in full else w[s] * rate for s in order}
        full |= more


@pytest.mark.parametrize("which", ["odd", "docs"])
def test_mixing(which, request):
    df = request.getfixturevalue(which)
    sizes = defaultdict(int)
    for r in df.collect():
        sizes[r["source"]] += len(WORD.findall(r["text"] or ""))
    want = brute_targets(sizes)
    out = mixing.mix(df).collect()
    source = {r["doc_id"]: r["source"] for r in df.collect()}
    taken, largest = defaultdict(int), defaultdict(int)
    for r in out:
        s = source[r["doc_id"]]
        assert math.isclose(r["target"], want[s], rel_tol=1e-9) and r["source_size"] == sizes[s]
        assert r["taken"] in (0, r["size"], 2 * r["size"])
        taken[s] += r["taken"]
    assert len(out) == df.count()
    if which == "docs":
        for s in want:
            assert abs(taken[s] - want[s]) <= 0.05 * want[s] + 50
    again = mixing.mix(df).collect()
    key = lambda r: tuple(map(str, r))
    assert sorted(map(key, out)) == sorted(map(key, again))


def test_mixing_moves_keep_totals():
    rng = np.random.default_rng(0)
    sizes, pi = [int(x) for x in rng.integers(1, 500, 400)], [0.3] * 400
    out = mixing.flight(sizes, pi, 5, land=False)
    assert sum(0 < p < 1 for p in out) <= 2
    assert math.isclose(sum(out), 120, abs_tol=1e-6) and math.isclose(np.dot(out, sizes), 0.3 * sum(sizes), rel_tol=1e-9)
    assert set(mixing.flight(sizes, pi, 5, land=True)) <= {0.0, 1.0}


def test_mixing_levels_and_empty(spark, empty):
    df = spark.createDataFrame([(i, "w " * (i % 50 + 1), "ab"[i % 2]) for i in range(3000)], "doc_id long, text string, source string")
    out = mixing.mix(df, block=64).groupBy("source_size", "target").agg(F.sum("taken").alias("t")).collect()
    assert all(abs(r["t"] - r["target"]) <= 60 for r in out)
    assert mixing.mix(empty).count() == 0
    kept = mixing.mixed(df)
    assert kept.columns == df.columns and kept.count() == mixing.mix(df).agg(F.sum("copies")).first()[0]


# ---- 2 ------------------------------------------------------------------------------------------


def test_language(odd, empty, docs):
    out = {r["doc_id"]: r for r in langid.identify(docs).collect()}
    truth = {r["doc_id"]: r["lang"] for r in docs.collect()}
    held = [i for i in out if out[i]["held_out"]]
    assert set(held) == {i for i in truth if zlib.crc32(str(i).encode()) % 4 == 2}
    assert np.mean([out[i]["lang_pred"] == truth[i] for i in held]) > 0.95
    odd_out = langid.identify(odd).collect()
    assert len(odd_out) == odd.count() and all(0 <= r["score"] <= 1 for r in odd_out)
    for r in odd_out:
        if r["doc_id"] in (0, 1, 2, 8):
            assert r["lang_pred"] == "und"
    assert langid.identify(empty).count() == 0
    assert {r["lang_pred"] for r in langid.identify(docs.withColumn("lang", F.lit(None).cast("string"))).collect()} == {"und"}


def test_codewords():
    for n in (2, 4, 6, 9):
        code = langid.codewords(n)
        assert len({tuple(r) for r in code}) == n and langid._radius(code) >= (0 if n < 4 else 1)


# ---- 3 ------------------------------------------------------------------------------------------


def model_path():
    from graphloom import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


@pytest.mark.parametrize("which", ["odd", "docs"])
def test_pieces(which, request):
    import sentencepiece

    df = request.getfixturevalue(which)
    sp = sentencepiece.SentencePieceProcessor(model_file=model_path())
    text = dict(texts_of(df))
    out = pieces.encode(df, model_path()).collect()
    assert len(out) == df.count()
    for r in out:
        assert r["ids"] == sp.encode(text[r["doc_id"]] or "") and r["parity"] and r["n_tokens"] == len(r["ids"])
        assert r["round_trip"] == ("▁" not in (text[r["doc_id"]] or ""))
    back = pieces.decode(pieces.encode(df, model_path()), model_path()).collect()
    for r in back:
        assert r["text"] == sp.decode(sp.encode(text[r["doc_id"]] or ""))


def test_pieces_keep_columns(odd, empty):
    out = pieces.add_pieces(odd, model_path())
    assert [c for c in odd.columns if c != "ids"] == out.columns[: len(odd.columns) - 1] and out.count() == odd.count()
    assert pieces.encode(empty, model_path()).count() == 0


# ---- 4 ------------------------------------------------------------------------------------------


def brute_lines(rows, threshold=(4, 5)):
    occ = [(i, j, re.sub("[\x20\x09-\x0d]+", " ", x).strip(" ").lower()) for i, t in sorted(rows) for j, x in enumerate((t or "").split("\n")) if WORD.search(x)]
    lines = sorted({n for _, _, n in occ})
    sets = [frozenset(n[k : k + 5] for k in range(len(n) - 4)) or frozenset([n]) for n in lines]
    root = list(range(len(lines)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    inverted = defaultdict(list)
    links = []
    for i, s in enumerate(sets):
        met = Counter(j for x in s for j in inverted[x])
        for j, n in met.items():
            if threshold[1] * n >= threshold[0] * (len(s) + len(sets[j]) - n):
                links.append((i, j))
                root[find(i)] = find(j)
        for x in s:
            inverted[x].append(i)
    at = {n: i for i, n in enumerate(lines)}
    seen, drop = {}, defaultdict(set)
    for i, j, n in occ:
        if find(at[n]) in seen:
            drop[i].add(j)
        else:
            seen[find(at[n])] = (i, j)
    return drop, len(links)


def test_lines(docs):
    want, links = brute_lines([(i, t) for i, t in texts_of(docs)])
    got = {r["doc_id"]: set(r["dropped"]) for r in linededup.decide(docs).collect()}
    total = sum(map(len, want.values()))
    missed = sum(len(want[i] - got[i]) for i in got)
    assert sum(len(got[i] - want[i]) for i in got) == 0
    assert missed <= max(2, 0.05 * links) and total > 100


def test_lines_edges(odd, empty):
    out = {r["doc_id"]: r for r in linededup.decide(odd).collect()}
    assert out[0]["n_lines"] == 0 and out[16]["n_lines"] == 4 and set(out[16]["dropped"]) >= {2, 4}
    assert out[6]["n_dropped"] == 1  # A B C after a b c
    kept = linededup.without_repeats(odd)
    assert kept.columns == odd.columns and kept.count() == odd.count()
    text = {r["doc_id"]: r["text"] for r in kept.collect()}
    assert text[0] is None and text[16] == "x\ny\n" and text[6] == ""
    assert linededup.decide(empty).count() == 0


def test_crowded_bucket(spark):
    base = "the same line with many words that all copies of it have in common, number "
    df = spark.createDataFrame([(i, f"{base}{i:03d}") for i in range(150)], "doc_id long, text string")
    assert linededup.decide(df, pairs_up_to=8).where("n_dropped = 0").count() == 1


def test_components(spark):
    rng = np.random.default_rng(4)
    links = [(int(a), int(b)) for a, b in rng.integers(0, 300, (250, 2))] + [(i, i + 1) for i in range(1000, 1060)]
    root = {}

    def find(x):
        root.setdefault(x, x)
        while root[x] != x:
            x = root[x]
        return x

    for a, b in links:
        root[find(a)] = find(b)
    got = defaultdict(set)
    for r in components(spark.createDataFrame(links, "a long, b long")).collect():
        got[r["root"]].add(r["node"])
    want = defaultdict(set)
    for x in {y for p in links if p[0] != p[1] for y in p}:
        want[find(x)].add(x)
    assert sorted(map(sorted, got.values())) == sorted(map(sorted, want.values()))


# ---- 5 ------------------------------------------------------------------------------------------


def brute_statistics(text):
    t = text or ""
    w = WORD.findall(t)
    c = Counter(zip(w, w[1:], w[2:]))
    covered = {k + d for k in range(len(w) - 2) if c[tuple(w[k : k + 3])] > 1 for d in range(3)}
    lines = [x for x in t.split("\n") if WORD.search(x)]
    failed = len(w) < 50 or 100 * len(covered) > 50 * len(w)
    return len(w), sum(map(len, w)), sum(ch in "#*$%&|<>" for ch in t), len(lines) - len(set(lines)), len(covered), failed


@pytest.mark.parametrize("which", ["odd", "docs"])
def test_quality(which, spark, request):
    df = request.getfixturevalue(which)
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    text = dict(texts_of(df))
    out = quality.judge(df, labels).collect()
    assert len(out) == df.count()
    for r in out:
        got = tuple(r[c] for c in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed"))
        assert got == brute_statistics(text[r["doc_id"]])
        assert not (r["base_failed"] and r["kept"])
    kept = quality.keep_good(df, labels)
    assert kept.columns == df.columns and kept.count() == sum(r["kept"] for r in out)


def test_quality_separates(spark):
    df, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    j = quality.judge(df, labels).join(labels, "doc_id").where("not base_failed")
    good, bad = (j.where(f"quality = {q}").agg(F.avg(F.col("kept").cast("double"))).first()[0] for q in (1, 0))
    assert good > 0.98 and bad < 0.2


def test_quality_empty(empty, spark):
    assert quality.judge(empty, spark.createDataFrame([], "doc_id long, quality int")).count() == 0


# ---- 6 ------------------------------------------------------------------------------------------


def test_warc(spark):
    rows = [(1, "http://a/", "same"), (2, "http://b/\r\nx", "same"), (3, None, None), (4, "u", ""), (5, "u", "é" * 5000), (6, "u", "WARC/1.1\r\n\r\n0\r\n\r\n"), (7, "u", "é" * 5000), (None, "u", "lost"), (1, "http://a/", "same")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    for options in ({}, {"segment": 300, "chunk": 70}, {"chunk": None, "segment": 1000, "archive_bytes": 2000}):
        out = warc.round_trip(df, **options).collect()
        assert len(out) == len(rows) and all(r["problem"] is None for r in out)
        html = {p: h for p, _, h in rows}
        last = {}
        for p, _, h in rows:
            if p is not None:
                last[h or ""] = max(last.get(h or "", -1), p)
        for r in out:
            body = (html[r["page_id"]] or "").encode()
            assert r["payload_bytes"] == len(body) and r["payload_digest"] == base64.b32encode(hashlib.sha1(body).digest()).decode()
            if r["page_id"] is not None:
                own = last[body.decode()]
                assert (r["record_type"], r["refers_to"]) == (("response", None) if own == r["page_id"] else ("revisit", own))
    assert warc.round_trip(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_warc_threshold_and_damage(spark, tmp_path):
    df = spark.createDataFrame([(1, "u", "ab"), (2, "u", "ab"), (3, "u", "x" * 900)], "page_id long, url string, html string")
    assert {r["record_type"] for r in warc.round_trip(df, least_bytes=3).collect()} == {"response"}
    path = str(tmp_path / "w")
    warc.write(df.coalesce(1), path, segment=300, chunk=64)
    whole = {r["page"]: r for r in warc.read(spark, path).collect()}
    assert whole["3"]["payload"] == b"x" * 900 and whole["3"]["problem"] is None
    file = next((tmp_path / "w").glob("part-*"))
    data = file.read_bytes()
    first = data.index(b"WARC-Segment-Number: 2")
    start = data.rindex(b"WARC/1.1", 0, first)
    end = data.index(b"WARC/1.1", first)
    (tmp_path / "cut").mkdir()
    (tmp_path / "cut" / "a.warc").write_bytes(data[:start] + data[end:])
    assert "missing" in [r for r in warc.read(spark, str(tmp_path / "cut")).collect() if r["page"] == "3"][0]["problem"]
    with pytest.raises(ValueError):
        warc.unchunked(b"5\r\nabc\r\n0\r\n\r\n")


# ---- 7 ------------------------------------------------------------------------------------------


def brute_fingerprint(text, width=3):
    import xxhash

    t = re.sub("[A-Z]", lambda m: m[0].lower(), text or "")
    w = WORD.findall(t)
    if not w:
        return 0
    grams = [" ".join(w[i : i + width]) for i in range(len(w) - width + 1)] if len(w) >= width else [" ".join(w)]
    ones = [0] * 64
    for g in grams:
        h = xxhash.xxh64(g.encode(), seed=42).intdigest()
        for b in range(64):
            ones[b] += h >> b & 1
    return sum(1 << b for b in range(64) if 2 * ones[b] > len(grams))


def brute_groups(fps):
    root = {f: f for f in fps}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    every = np.array(sorted(root), np.uint64)
    for f in every:
        for g in every[np.bitwise_count(every ^ f) <= 3]:
            root[find(int(f))] = find(int(g))
    return {f: find(f) for f in fps}


@pytest.mark.parametrize("which", ["odd", "docs"])
def test_simhash(which, request):
    df = request.getfixturevalue(which)
    fp = {i: brute_fingerprint(t) for i, t in texts_of(df)}
    group = brute_groups(set(fp.values()))
    least = {}
    for i, f in fp.items():
        least[group[f]] = min(i, least.get(group[f], i))
    out = simhash.near_duplicates(df).collect()
    assert len(out) == df.count()
    for r in out:
        assert r["fingerprint"] == f"{fp[r['doc_id']]:016x}" and r["component_id"] == least[group[fp[r["doc_id"]]]]
    kept = simhash.keep_one(df)
    assert kept.columns == df.columns and sorted(r["doc_id"] for r in kept.collect()) == sorted(least.values())


@pytest.mark.parametrize("hot", [20000, 30])
def test_trie_join(spark, hot):
    rng = np.random.default_rng(7)
    centres = rng.integers(0, 1 << 63, 20, dtype=np.uint64)
    values = {int(c) for c in centres}
    for _ in range(600):  # a crowd around each centre, and chains
        v = int(rng.choice(sorted(values)[:200] if len(values) > 200 else sorted(values)))
        for b in rng.integers(0, 64, rng.integers(1, 4)):
            v ^= 1 << int(b)
        values.add(v)
    signed = [(v - (1 << 64) if v >> 63 else v,) for v in values]
    links = simhash.hamming_links(spark.createDataFrame(signed, "fp long"), 3, hot=hot).collect()
    un = lambda x: x & ((1 << 64) - 1)
    assert all((un(r["a"]) ^ un(r["b"])).bit_count() <= 64 for r in links)
    root = {v: v for v in values}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for r in links:
        root[find(un(r["a"]))] = find(un(r["b"]))
    want = brute_groups(values)
    pairs = {(find(v), want[v]) for v in values}
    assert len(pairs) == len({a for a, _ in pairs}) == len({b for _, b in pairs})


def test_simhash_empty(empty):
    assert simhash.near_duplicates(empty).count() == 0 and simhash.keep_one(empty).count() == 0


# ---- 8 ------------------------------------------------------------------------------------------


def brute_substring(rows, width=20):
    seen, out = {}, {}
    for i, t in sorted(set(rows), key=lambda r: r[0]):
        w = WORD.findall(t or "")
        gone = [False] * len(w)
        for s in range(len(w) - width + 1):
            k = tuple(w[s : s + width])
            if k in seen:
                gone[s : s + width] = [True] * width
            else:
                seen[k] = (i, s)
        kept = " ".join(x for x, g in zip(w, gone) if not g)
        out[i] = (len(w), sum(gone), hashlib.sha256(kept.encode()).hexdigest())
    return out


@pytest.mark.parametrize("which", ["odd", "docs"])
def test_substring(which, request):
    df = request.getfixturevalue(which)
    want = brute_substring(texts_of(df))
    out = substring.remove_repeats(df).collect()
    assert len(out) == df.count()
    for r in out:
        assert (r["n_words"], r["n_removed"], r["kept_sha256"]) == want[r["doc_id"]]
    for r in substring.kept_texts(df).collect():
        assert hashlib.sha256(r["kept"].encode()).hexdigest() == want[r["doc_id"]][2]


def test_substring_shifted_overlaps(spark):
    rng = np.random.default_rng(9)
    base = [f"t{rng.integers(12)}" for _ in range(400)]
    rows = []
    for i in range(60):  # pieces of one text at many offsets, some with a changed word, few words in all
        a = int(rng.integers(0, 330))
        w = base[a : a + int(rng.integers(15, 70))]
        if i % 3 == 0:
            w[int(rng.integers(len(w)))] = "changed"
        rows.append((i, " ".join(w)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    want = brute_substring(rows)
    for bits in (15, 27):  # a filter that is nearly full changes nothing
        for r in substring.remove_repeats(df, filter_bits=bits).collect():
            assert (r["n_words"], r["n_removed"], r["kept_sha256"]) == want[r["doc_id"]]


def test_substring_empty(empty):
    assert substring.remove_repeats(empty).count() == 0


# ---- 9 ------------------------------------------------------------------------------------------


def brute_nearest(rows, every, k):
    fine = [(i, np.array(v, float)) for i, v in rows if v is not None and all(x is not None and math.isfinite(x) for x in v) and any(v)]
    out = {}
    for q, qv in fine:
        if q % every == 0:
            d = sorted((float(np.sqrt(((qv - v) ** 2).sum())), i) for i, v in fine if i != q)
            out[q] = d[:k]
    return out


def test_nearest_edges(spark):
    rng = np.random.default_rng(2)
    rows = [(i, [float(x) for x in rng.normal(size=8)]) for i in range(300)]
    rows += [(300 + i, rows[5][1]) for i in range(30)]  # a crowd of equal vectors
    rows += [(400, None), (405, [0.0] * 8), (410, [1.0] * 7 + [float("nan")]), (415, [1.0] * 7 + [None]), (420, [float("inf")] * 8)]
    df = spark.createDataFrame([(i, v, 1, 2) for i, v in rows], "vec_id long, embedding array<double>, label int, entry int")
    want = brute_nearest(rows, 5, 10)
    got = defaultdict(list)
    for r in neighbours.nearest(df, every=5, curves=12, block=64).orderBy("query_id", "rank").collect():
        assert r["rank"] == len(got[r["query_id"]]) + 1
        got[r["query_id"]].append((r["score"], r["vec_id"]))
    assert set(got) == set(want)
    hits = sum(len({i for _, i in want[q]} & {i for _, i in got[q]}) for q in want)
    assert hits >= 0.9 * sum(map(len, want.values()))
    assert [i for _, i in got[5]] == [i for _, i in want[5]] and all(s == 0 for s, _ in got[5])


def test_nearest_few_and_none(spark):
    schema = "vec_id long, embedding array<float>"
    assert neighbours.nearest(spark.createDataFrame([], schema)).count() == 0
    assert neighbours.nearest(spark.createDataFrame([(0, [1.0, 2.0])], schema)).count() == 0
    few = neighbours.nearest(spark.createDataFrame([(0, [1.0, 2.0]), (1, [1.0, 3.0]), (2, [5.0, 2.0])], schema)).orderBy("rank").collect()
    assert [(r["query_id"], r["vec_id"], r["score"]) for r in few] == [(0, 1, 1.0), (0, 2, 4.0)]


def test_hilbert_keys_are_a_walk():
    for dims, bits in ((2, 4), (3, 3)):
        side = 1 << bits
        cells = np.stack(np.meshgrid(*[np.arange(side)] * dims, indexing="ij"), -1).reshape(-1, dims)
        keys = neighbours.hilbert_keys(cells, bits)
        assert sorted(keys) == list(range(side**dims))
        walk = cells[np.argsort(keys)]
        assert (np.abs(np.diff(walk, axis=0)).sum(1) == 1).all()


# ---- 10 -----------------------------------------------------------------------------------------


@pytest.mark.parametrize("which", ["odd", "docs"])
def test_token_counts(which, request):
    from graphloom import _tokenizer_assets
    from tokenizers import Tokenizer

    df = request.getfixturevalue(which)
    path = _tokenizer_assets.path("word_bpe_49k.json")
    t, text = Tokenizer.from_file(path), dict(texts_of(df))
    out = tokens.count_tokens(df, path).collect()
    assert len(out) == df.count()
    for r in out:
        x = text[r["doc_id"]] or ""
        n = len(t.encode(x, add_special_tokens=False).ids)
        assert (r["n_bytes"], r["n_tokens"], r["over_limit"]) == (len(x.encode()), n, n > 2048)


def test_token_counts_empty(empty):
    from graphloom import _tokenizer_assets

    assert tokens.count_tokens(empty, _tokenizer_assets.path("word_bpe_49k.json")).count() == 0
