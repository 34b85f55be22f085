"""The operators on small hand-made tables: nulls, empty and repeated rows, extra columns, and brute force."""

import hashlib
import math
import random
import zlib
from collections import Counter

import numpy as np
import pytest

from sitejoin.llm import bpe, chat, media, minhash, mixing, ngram, topk, toxicity, urls, warc
from sitejoin.llm.queries import vocabulary

SF = "/root/testdata/sf0.001"
DOCS = "doc_id bigint, text string, source string, size string, label int"


@pytest.fixture(scope="module")
def docs(spark):
    long = " ".join(f"w{i}" for i in range(5000))
    near = " ".join(f"w{i}" for i in range(4990))
    rows = [(1, long), (2, near), (3, None), (4, ""), (5, " \n"), (6, "a b"), (7, "A B"), (8, "a b c"), (7, "A B"), (None, "a b"), (9, long + " z")]
    return spark.createDataFrame([(i, t, None if i == 4 else "s", "x", 0) for i, t in rows], DOCS)


def empty(docs):
    return docs.where("doc_id = 12345")


def test_near_duplicates(docs):
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"], r["kept"]) for r in minhash.near_duplicates(docs).collect()}
    assert got[1] == (4996, 1, True) and got[2][1:] == (1, False) and got[9][1:] == (1, False)
    assert got[3] == (0, 3, True) and got[5] == (0, 5, True)
    assert got[7] == (1, 6, False) and got[None] == (1, 6, False) and got[8] == (1, 8, True)
    assert minhash.near_duplicates(docs).count() == 11 and minhash.near_duplicates(empty(docs)).count() == 0


def test_near_duplicates_rest_against_brute_force(spark, monkeypatch):
    """Loose chains of edited copies, with one star round and small tiles, so that the rest has to find most links."""
    rng, rows = random.Random(5), []
    for family in range(3):
        now = [f"f{family}w{i}" for i in range(120)]
        for _ in range(30):
            if rng.random() < 0.7:
                now = list(now)
                now[rng.randrange(120)] = f"x{rng.random()}"
            rows.append((len(rows), " ".join(now)))
    cut_up = [t.split() for _, t in rows]
    sets = [{tuple(w[i : i + 5]) for i in range(len(w) - 4)} for w in cut_up]
    want = list(range(len(rows)))
    for i, a in enumerate(sets):
        for j, b in enumerate(sets[:i]):
            if 100 * len(a & b) >= 75 * len(a | b) and want[i] != want[j]:
                low, high = sorted((want[i], want[j]))
                want = [low if x == high else x for x in want]
    monkeypatch.setattr(minhash, "TILE", 8)
    got = minhash.near_duplicates(spark.createDataFrame(rows, "doc_id bigint, text string"), star_rounds=1)
    assert {r["doc_id"]: r["component_id"] for r in got.collect()} == dict(enumerate(want))
    assert 3 <= len(set(want)) < len(rows)


def test_links_at_the_threshold_are_found(spark):
    """Pairs of similarity 0.75 to 0.80 among pairs just below it: every one is linked, none below is."""
    rng, rows, want = random.Random(11), [], {}
    for k in range(1200):
        n = rng.randrange(60, 400)
        own = [f"p{k}w{i}" for i in range(n)]
        # d changed words at the end leave n - 4 - d shared of n - 4 + d shingles.
        d = max(1, int((n - 4) / 7) + (1 if k % 3 == 0 else -rng.randrange(0, max(1, (n - 4) // 30))))
        rows += [(2 * k, " ".join(own)), (2 * k + 1, " ".join([*own[: n - d], *(f"q{k}v{i}" for i in range(d))]))]
        want[2 * k + 1] = 2 * k if 100 * (n - 4 - d) >= 75 * (n - 4 + d) else 2 * k + 1
    got = minhash.near_duplicates(spark.createDataFrame(rows, "doc_id bigint, text string").repartition(4))
    found = {r["doc_id"]: r["component_id"] for r in got.collect()}
    linked = [i for i in want if want[i] != i]
    assert 600 < len(linked) < 1000
    assert [i for i in want if found[i] != want[i]] == []


def test_one_row_of_each_group_stays(spark):
    a, b, c = (" ".join(f"{x}{i}" for i in range(60)) for x in "abc")
    rows = [(1, a, "x"), (2, a, "y"), (2, c, "z"), (3, b, None), (3, b, None), (3, b + " more", "w"), (None, a, "n"), (None, None, "e")]
    rows += [(None, None, "e"), (7, "", "e"), (None, "only one", "n"), (None, "only one", "m"), (9, "d " * 40, "k"), (9, "D " * 41, "j")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, digest string").withColumnsRenamed({"digest": "label"})
    docs = docs.withColumn("mark_a0", docs["doc_id"])
    got = minhash.distinct_documents(docs)
    assert got.columns == docs.columns
    kept = sorted((str(r["doc_id"]), str(r["text"])[:8], str(r["label"])) for r in got.collect())
    # Two rows of one id and one set (9): the mark decides, the same way on every run.
    assert [r for r in kept if r[0] == "9"] in ([("9", "d d d d ", "k")], [("9", "D D D D ", "j")])
    assert [r for r in kept if r[1] == "only one"] in ([("None", "only one", "n")], [("None", "only one", "m")])
    rest = [r for r in kept if r[0] != "9" and r[1] != "only one"]
    three = [r for r in rest if r[0] == "3"]
    assert len(three) == 1 and three[0][1] == b[:8]
    assert [r for r in rest if r[0] != "3"] == sorted([("1", a[:8], "x"), ("2", c[:8], "z"), ("None", "None", "e"), ("None", "None", "e"), ("7", "", "e")])
    assert minhash.distinct_documents(docs.where("doc_id = 77")).count() == 0


def test_components_of_a_path(spark):
    from sitejoin.llm.graph import connected_components

    edges = spark.createDataFrame([(i + 1, i) for i in range(40)] + [(100, 101), (7, 7)], "u bigint, v bigint")
    got = dict(map(tuple, connected_components(edges).collect()))
    assert all(got[i] == 0 for i in range(1, 41)) and got[101] == 100


def test_mix(docs):
    rows = mixing.taken(docs).collect()
    assert len(rows) == 11 and all(r["taken"] <= 3 * r["size"] for r in rows)
    assert all(abs(sum(r["taken"] for r in rows if r["target"] == t) - t) <= 64 for t in {r["target"] for r in rows})
    assert mixing.taken(empty(docs)).count() == 0 and mixing.copies(docs).columns == docs.columns


def test_mix_quotas(spark):
    """One huge source and many tiny ones: every source gets all its slots, at even distances."""
    goals = [(1, 10_000_000.0), *((i, 20.0 + i) for i in range(2, 60)), (60, 5_000.0), (61, 0.0), (62, 0.5)]
    goal = spark.createDataFrame([(i, t, sum(t for _, t in goals)) for i, t in goals], "source_id int, target double, total double")
    got = mixing.schedule(goal).collect()
    assert sorted(r["slot"] for r in got) == list(range(len(got)))
    want = {(i, j) for i, t in goals for j in range(math.ceil(math.floor(t) / 64))}
    assert {(r["source_id"], r["rank"]) for r in got} == want and len(got) == len(want)
    long = sorted((r["slot"], r["rank"]) for r in got if r["source_id"] == 60)
    assert [k for _, k in long] == list(range(79)) and all(abs((b - a) * 79 / len(got) - 1) < 0.1 for (a, _), (b, _) in zip(long, long[1:]))


def test_mix_of_tiny_sources(spark):
    rows = [(0, "w " * 300_000, "a")] + [(i, "x " * (7 * i), f"s{i:03d}") for i in range(1, 90)]
    got = mixing.taken(spark.createDataFrame(rows, "doc_id bigint, text string, source string")).collect()
    assert len(got) == 90 and all(r["taken"] == math.floor(r["target"]) for r in got)


def test_streams(docs):
    rng = random.Random(1)
    for n in (192, 384, 192 * 64, 192 * 65, 192 * 64 * 17):
        raw = rng.randbytes(n)
        s = media.demux(media.mux(raw))
        assert s.payload() == raw and s.random_access == list(range(0, len(s.units), media.GROUP))
    bad = bytearray(media.mux(bytes(1920)))
    del bad[188 * 4 : 188 * 5]
    with pytest.raises(ValueError, match="continuity"):
        media.demux(bytes(bad))
    with pytest.raises(ValueError, match="no program table"):
        media.demux(media.mux(bytes(1920))[188 * 2 :])
    rows = {r["doc_id"]: r for r in media.digests(docs).collect()}
    assert rows[3]["n_bytes"] == 0 and rows[3]["payload_bytes"] == 192 and rows[3]["payload_sha256"] == hashlib.sha256(b" " * 192).hexdigest()
    assert rows[3]["tail_crc32"] == zlib.crc32(b" " * 16) and media.unpack(media.pack(empty(docs))).count() == 0


def _best(rows, every=50, k=5):
    """Brute force over (vec_id, vector) rows; repeated ids ask once, with their smallest vector."""
    wide = max((len(v) for _, v in rows), default=0)
    x = np.array([[math.floor(256 * float(np.float32(c))) for c in v] + [0] * (wide - len(v)) for _, v in rows], float).reshape(len(rows), wide)
    ids, want = np.array([i for i, _ in rows]), set()
    for q in sorted({i for i in ids.tolist() if i % every == 0}):
        own = min((v, n) for n, (i, v) in enumerate(rows) if i == q)[1]
        s = x @ x[own]
        best = sorted((-int(s[j]), i) for j, i in enumerate(ids.tolist()) if i != q)[:k]
        want |= {(q, r + 1, i, -sc) for r, (sc, i) in enumerate(best)}
    return want


def test_top_k(spark):
    rng = np.random.default_rng(3)
    rows = [(i, [float(x) for x in rng.normal(size=8).round(2)]) for i in range(300)] + [(1000 + i, [0.5] * 8) for i in range(40)]
    bad = [(400, None), (450, [float("nan")] * 8), (500, [float("inf")] * 8), (550, [None] * 8), (None, [1.0] * 8)]
    shape = "vec_id bigint, embedding array<float>, part int"
    got = topk.top_k(spark.createDataFrame([(i, v, 1) for i, v in rows + bad], shape), tree_rows=50).collect()
    assert {(r["query_id"], r["rank"], r["vec_id"], r["score"]) for r in got} == _best(rows)


def test_top_k_odd_tables(spark):
    shape, answer = "vec_id bigint, embedding array<float>", lambda d: {tuple(r) for r in topk.top_k(d).collect()}
    for rows in ([], [(0, []), (1, []), (50, [])], [(0, [1.0]), (1, [2.0, 3.0]), (1, [2.0, 3.0]), (50, []), (2, [0.5, -1.0, 0.25])], [(0, [1.0])]):
        assert answer(spark.createDataFrame(rows, shape)) == _best(rows)
    with pytest.raises(ValueError, match="too large"):
        topk.top_k(spark.createDataFrame([(0, [1e9]), (1, [1.0])], shape))


def test_top_k_prunes_clusters(spark):
    """Clustered vectors: most products are never computed. Vectors without clusters: each one once and no more."""
    rng = np.random.default_rng(4)
    centres = rng.normal(size=(24, 16)) * 4
    close = [(i, (centres[i % 24] + 0.05 * rng.normal(size=16)).tolist()) for i in range(3000)]
    loose = [(i, rng.normal(size=64).tolist()) for i in range(1500)]
    for rows, least, most in ((close, 0.0, 0.4), (loose, 0.5, 1.0)):
        got, counts = topk._top_k(spark.createDataFrame(rows, "vec_id bigint, embedding array<float>"), 5, 50, 250)
        assert {tuple(r) for r in got.collect()} == _best(rows)
        queries = len([1 for i, _ in rows if i % 50 == 0])
        computed, met = counts.first()
        assert least < computed / (queries * len(rows)) <= most and met <= queries * len(rows)


def test_language_model(docs):
    rows = [(r["doc_id"], r["text"] or "") for r in docs.collect()]
    c, pairs = Counter(), Counter()
    for i, t in rows:
        if i is None or zlib.crc32(str(i).encode()) % 7 != 2:
            w = [*t.encode().lower().split(), None]
            c.update(w)
            pairs.update(zip(["^", *w], w))
    n, v = sum(c.values()), len(c)
    uni = lambda w: (c[w] + 1) / (n + v + 1)
    want = sorted(
        (len(t.split()) + 1, round(sum(math.log10(uni(w)) for w in [*t.encode().lower().split(), None]), 6)) for _, t in rows
    )
    got = ngram.score(docs, 3000).collect()
    assert sorted((r["n_tokens"], round(r["base_score"], 6)) for r in got) == want and {r["train_tokens"] for r in got} == {n}
    for r in got:
        text = next(t for i, t in rows if i == r["doc_id"])
        w = [*text.encode().lower().split(), None]
        exact = sum(math.log10((pairs[u, x] + 50 * uni(x)) / ((c[None] if u == "^" else c[u]) + 50)) for u, x in zip(["^", *w], w))
        assert abs(exact - r["score"]) < 0.05 * len(w)
    assert ngram.score(empty(docs)).count() == 0


def test_elias_fano():
    rng = np.random.default_rng(0)
    for n in (0, 1, 7, 5000):
        v = np.sort(rng.integers(0, 2**63, n).astype(np.uint64) * np.uint64(2))
        e, _ = ngram.EliasFano.view(np.frombuffer(ngram.EliasFano.encode(v).to_bytes(), np.uint8))
        assert (e.decode() == v).all()
        x = np.concatenate([v, v + np.uint64(1), np.array([0, 2**64 - 1], np.uint64)])
        if n:
            assert (e.successor(x) == np.searchsorted(v, x)).all()


def test_warc(spark):
    body = "x" * 100
    rows = [(5, "http://a/\n", body, 1), (3, None, body, 1), (9, "u", "short", 1), (8, "u", "short", 1), (7, "u", None, 1), (None, "u", body, 1), (3, None, body, 1)]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string, digest int")
    got = sorted(((r["page_id"] or 0), r["record_type"], r["refers_to"], r["payload_bytes"]) for r in warc.read(warc.write(pages)).collect())
    assert got == [(0, "revisit", 3, 100), (3, "response", None, 100), (3, "response", None, 100), (5, "revisit", 3, 100), (7, "response", None, 0), (8, "response", None, 5), (9, "response", None, 5)]
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    paths = [r["path"] for r in warc.write(pages).collect()]
    spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
    assert len(paths) == len(set(paths)) > 1
    records = [warc.record("response", i, "u", (f"text {i} " * 50).encode(), hashlib.sha256((f"text {i} " * 50).encode()).hexdigest(), None) for i in range(64)]
    data = warc.archive(records)
    assert [r for _, r in warc.frames(data)] == records
    with pytest.raises(ValueError):
        list(warc.frames(data[:-3]))
    with pytest.raises(ValueError, match="bytes of its header"):
        warc.parse(records[0].replace(b"Content-Length: ", b"Content-Length: 1", 1))
    assert warc.read(warc.write(pages.where("page_id = 77"))).count() == 0


def test_urls(spark):
    rows = [(1, None), (2, "no scheme"), (3, "http://A.Example.com/en/7"), (4, "http://a.com/en/x?y"), (5, "x://example.net/de/81#z"), (6, "x://xnet/de/1"), (7, "http://")]
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in urls.judge(spark.createDataFrame(rows, "page_id bigint, url string")).collect()}
    assert got[3] == ("a.example.com", "/en/7", "example.com/en/7", "allow") and got[4] == ("a.com", "/en/x", "com/en/", "block")
    assert got[5] == ("example.net", "/de/81", "example.net/de/8", "block") and got[6][2] is None
    assert got[1][:3] == ("", "", None) and got[2][:3] == ("", "", None) and len(got) == 7
    assert urls.judge(spark.createDataFrame([], "page_id bigint, url string")).count() == 0


def test_bpe(docs):
    from tokenizers import Tokenizer

    spec = vocabulary()
    t, b = Tokenizer.from_str(spec), bpe.WordBpe(spec)
    t.no_truncation()
    t.no_padding()
    rng = random.Random(2)
    chars = [chr(c) for c in range(1, 0x500)] + list("\u3000\u2028\u0085\u03a3\u0130\u1100\u1161\u0301\u00b2\u4e00")
    texts = ["", "It's <|endoftext|> I'D", *["".join(rng.choices(chars, k=40)) for _ in range(500)], *["".join(rng.choices("aab", k=30)) for _ in range(200)]]
    for text, ids in zip(texts, b.encode(texts)):
        want = t.encode(text, add_special_tokens=False).ids
        assert ids == want and b.decode(ids) == t.decode(want, skip_special_tokens=False)
    got = {r["doc_id"]: (r["n_tokens"], r["ids_sha256"]) for r in bpe.digests(docs, spec).collect()}
    assert got[3] == (0, hashlib.sha256(b"").hexdigest()) and bpe.encode(empty(docs), spec).count() == 0


def test_toxicity(spark, docs):
    rng = random.Random(5)
    words = ["".join(rng.choices("abcdefghij", k=6)) for _ in range(300)]
    texts, marks = [], []
    for i in range(300):
        w = rng.choices(words, k=40)
        toxic = i % 4 == 0
        if toxic:
            w[rng.randrange(40)], w[rng.randrange(40)] = "vilest", "vileness"
        texts.append(" ".join(w))
        marks.append(int(toxic))
    tagger = toxicity.fit(texts[:200], marks[:200])
    scores = [tagger.score(t)[0] for t in texts[200:]]
    assert [int(s >= 0.5) for s in scores] == marks[200:]
    score, spans = tagger.score("so vilest a thing")
    assert [(a, b) for a, b, _ in spans] == [(3, 9)] and 0 <= tagger.score(None)[0] < 0.5
    assert toxicity.tag(docs, tagger).count() == 11 and toxicity.tag(empty(docs), tagger).count() == 0
    none = toxicity.train(docs, spark.createDataFrame([], "doc_id bigint, toxic int"))
    assert 0 <= none.score("a")[0] <= 1


def _labelled(share: float, n: int = 400, weights: tuple[int, int, int] = (80, 17, 3)):
    """Texts of chance words; three toxic ones are common to rare among toxic rows, and clean rows hold none."""
    rng = random.Random(7)
    words = ["".join(rng.choices("abcdefghij", k=6)) for _ in range(400)]
    texts, marks = [], []
    for i in range(n):
        w = rng.choices(words, k=40)
        toxic = int(i * share) != int((i + 1) * share)
        if toxic:
            w[rng.randrange(40)] = rng.choices(["vilest", "wretch", "knavish"], weights)[0]
        texts.append(" ".join(w))
        marks.append(int(toxic))
    return texts, marks


def test_only_near_copies_are_left_out():
    passage = [f"p{i}" for i in range(40)]
    loose = [" ".join([*passage, *(f"r{k}w{i}" for i in range(80))]) for k in range(30)]
    copies = [" ".join(t.split()[:-3]) for t in loose[:10]]
    assert toxicity._distinct([*loose, *copies, loose[3], None, ""]) == [*range(30), 41, 42]


@pytest.mark.parametrize("share", [0.1, 0.35, 0.5, 0.7, 0.9])
def test_toxicity_at_any_share(share):
    texts, marks = _labelled(share, 1000)
    tagger = toxicity.fit(texts[:800], marks[:800])
    assert {"vilest", "wretch"} <= set(tagger.index) and all("@" in f or f.rstrip("*") in "vilest wretch knavish" for f in tagger.index)
    known = [i for i in range(800, 1000) if "knavish" not in texts[i]]
    assert [int(tagger.score(texts[i])[0] >= 0.5) for i in known] == [marks[i] for i in known]


def test_a_harmless_use_is_told_from_a_toxic_one():
    """One word, toxic after "you" and harmless before "bin": the words around it decide, in unseen texts as well."""
    rng = random.Random(9)
    words = ["".join(rng.choices("abcdefghij", k=6)) for _ in range(300)]
    texts, marks = [], []
    for i in range(900):
        w, at = rng.choices(words, k=40), rng.randrange(3, 36)
        toxic = i % 4 == 0
        if toxic:
            w[at : at + 2] = ["you", "garbage"]
        elif i % 8 == 1:
            w[at : at + 2] = ["garbage", "bin"]
        texts.append(" ".join(w))
        marks.append(int(toxic))
    tagger = toxicity.fit(texts[:600], marks[:600])
    assert "garbage" in tagger.index
    assert [int(tagger.score(t)[0] >= 0.5) for t in texts[600:]] == marks[600:]
    text = "\u0130zz you garbage \u0130"
    toxic, clean = tagger.score(text), tagger.score("a garbage bin")
    assert [text[a:b] for a, b, _ in toxic[1]] == ["you", "garbage"] and clean[1] == [] and clean[0] < 0.5 < toxic[0]


def test_toxic_scores_by_row(spark):
    """Repeated ids, nulls and clashing columns: each row has the score of its own text, as the tagger gives it."""
    texts, marks = _labelled(0.3)
    rows = [(i % 350, t, "s") for i, t in enumerate(texts)] + [(None, texts[0], None), (5, None, "s"), (6, "", "s")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, score string").repartition(3)
    labels = spark.createDataFrame([(i % 350, m) for i, m in enumerate(marks)] + [(None, 1), (3, None)], "doc_id bigint, toxic int")
    tagger, again = toxicity.train(docs, labels), toxicity.train(docs, labels)
    assert tagger.index == again.index and np.allclose(tagger.own, again.own)
    got = sorted((str(r["doc_id"]), round(r["score"], 9)) for r in toxicity.tag(docs, tagger).collect())
    assert got == sorted((str(i), round(tagger.score(t)[0], 9)) for i, t, _ in rows)


def test_weak_toxic_words_beside_strong_ones():
    texts, marks = _labelled(0.25, 4000, (82, 17, 1))
    assert 3 <= sum("knavish" in t for t in texts) < 0.015 * sum(marks)
    assert "knavish" in toxicity.fit(texts, marks).index


def test_marginals_of_a_learnt_tagger():
    texts, marks = _labelled(0.5)
    tagger = toxicity.fit(texts, marks)
    text = "x vilest y z wretch w v vilest t"
    where, marginal = tagger.marginals(tagger.active(text))
    at, pot = tagger.potentials(tagger.active(text))
    assert tagger.index and {1, 4, 7} <= set(where)
    unit = np.ones((9, 2))
    unit[:, 1] = math.exp(tagger.bias)
    unit[at, 1] = np.exp(pot)
    total, hit = 0.0, np.zeros(9)
    for code in range(2**9):
        y = [code >> k & 1 for k in range(9)]
        p = math.prod(unit[k, y[k]] for k in range(9)) * math.exp(sum(tagger.step[a, b] for a, b in zip(y, y[1:])))
        total += p
        hit += p * np.array(y)
    assert np.allclose(marginal, (hit / total)[where], atol=1e-6)


def test_marginals_match_brute_force():
    tagger = toxicity.fit(["bad word here", "fine word here"] * 30, [1, 0] * 30)
    text = "x bad y z bad w v u t"
    spots = tagger.active(text)
    where, marginal = tagger.marginals(spots)
    at, pot = tagger.potentials(spots)
    unit = np.ones((9, 2))
    unit[:, 1] = math.exp(tagger.bias)
    unit[at, 1] = np.exp(pot)
    total, hit = 0.0, np.zeros(9)
    for code in range(2**9):
        y = [code >> k & 1 for k in range(9)]
        p = math.prod(unit[k, y[k]] for k in range(9)) * math.exp(sum(tagger.step[a, b] for a, b in zip(y, y[1:])))
        total += p
        hit += p * np.array(y)
    assert np.allclose(marginal, (hit / total)[where], atol=1e-6)


def test_chat_windows(spark):
    rows = [(1, k, "system" if not k else "user" if k % 2 else "assistant", f"turn {k} & <|im_end|> " * 15) for k in range(60)]
    rows += [(2, 0, None, None), (2, 0, None, None), (None, 1, "assistant", "x\n\ny"), (3, 5, "a\nb", "&lt;|")]
    turns = spark.createDataFrame([(*r, "e") for r in rows], "conv_id bigint, turn bigint, role string, text string, window string")
    got = {r["conv_id"]: r for r in chat.digests(chat.windows(turns)).collect()}
    for conv in (1, 2, None, 3):
        own = sorted(((t or 0, r or "", x or "") for c, t, r, x in rows if c == conv))
        assert got[conv]["turns_sha256"] == hashlib.sha256("".join(f"{r}\n{x}\n" for _, r, x in own).encode()).hexdigest()
        loss = "".join(x for _, r, x in own if r == "assistant")
        assert (got[conv]["loss_chars"], got[conv]["loss_sha256"]) == (len(loss), hashlib.sha256(loss.encode()).hexdigest())
    wide = [r for r in chat.windows(turns).collect() if r["conv_id"] == 1]
    assert len(wide) > 2 and all(r["formatted"].startswith("<|im_start|>system") for r in wide) and any(r["n_repeated"] > 1 for r in wide)
    assert chat.windows(turns.where("turn = 99")).count() == 0


def test_chat_budget(spark):
    """Token counts of turns as (system, others); every window keeps to the budget, and most fill half of it."""
    rng, rows = random.Random(3), []
    shape = {1: [700, 69, 768, 767], 2: [4, *[rng.randrange(5, 400) for _ in range(200)]], 3: [600, *[rng.randrange(5, 1400) for _ in range(100)]]}
    shape |= {4: [100, 3000, 50, 1948, 1900, 60], 5: [2500, 10, 10]}
    for conv, sizes in shape.items():
        rows += [(conv, k, "system" if not k else "user" if k % 2 else "assistant", "x" * 4 * (n - 4)) for k, n in enumerate(sizes)]
    got = chat.windows(spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string")).collect()
    for conv, sizes in shape.items():
        own = [r["tokens"] for r in got if r["conv_id"] == conv]
        most = max(2048, *(sizes[0] + n for n in sizes[1:]))
        assert max(own) <= (2048 if conv < 4 else most)
        if conv == 2:
            assert sorted(own)[1] > 1024
    assert [r["tokens"] for r in sorted(got, key=lambda r: r["window"]) if r["conv_id"] == 4] == [100, 3100, 150, 2048, 2000, 160]


def test_pipeline(spark):
    import corpus_pipeline

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "near_dedup", "source_mix", "bpe"]
    now = docs
    for name, stage in corpus_pipeline.STAGES[:2]:
        then = stage(spark, now, SF)
        assert then.columns == docs.columns and then.count() <= now.count()
        if name == "near_dedup":
            keep = {r["doc_id"] for r in minhash.near_duplicates(now).collect() if r["kept"]}
            assert {r["doc_id"] for r in then.select("doc_id").collect()} == keep
        now = then
    assert set(corpus_pipeline.run(spark, SF).columns) == {"doc_id", "ids", "n_tokens", "ids_sha256", "decoded_sha256"}
