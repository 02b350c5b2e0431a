"""Edge cases and brute-force checks of the corpus operators on small fixtures."""

import hashlib
import random
import re
import struct
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest

from keytree.llm import arrays, audio, fair_mix, html_crf, jaccard_join, langid, lm_diff, merkle, sstable, unigram, url_rules
from keytree.llm.components import connected_components

_tokenizer_assets = pytest.importorskip("keytree._tokenizer_assets")

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, size long, id string, n long, bucket int"
LONG = "word " * 30_000


def docs(spark, texts, ids=None):
    """Documents with columns whose names clash with ones that operators use inside."""
    ids = range(len(texts)) if ids is None else ids
    rows = [(i, t, ("en", "fr", None)[k % 3], ("a", "b", None)[k % 3], None, 5, "x", None, 1) for k, (i, t) in enumerate(zip(ids, texts))]
    return spark.createDataFrame(rows, SCHEMA)


EDGE = [None, "", "   \n\t ", "one", "One one", "one", LONG, "été déjà vu — 漢字 🙂", "a\n\nb\n\n\nc", "x" * 5000]


def words_of(text):
    low = bytes.maketrans(bytes(range(65, 91)), bytes(range(97, 123)))
    return re.findall(rb"[^\x20\x09-\x0D]+", (text or "").encode().translate(low))


def random_texts(seed, n=60):
    rng = random.Random(seed)
    base = [[rng.choice("abcdefghijklmnop") * rng.randint(1, 3) for _ in range(rng.choice((2, 4, 9, 15, 30, 60)))] for _ in range(n // 6)]
    out = []
    for _ in range(n):
        words = list(rng.choice(base))
        for _ in range(rng.choice((0, 0, 1, 1, 2, 4))):
            k = rng.randrange(len(words) + 1)
            if rng.random() < 0.5:
                words.insert(k, rng.choice("xyz"))
            elif words and k < len(words):
                words[k] = rng.choice("uvw")
        out.append(" ".join(words))
    return out


# --- word arrays ---


def test_words_match_a_regular_expression_over_small_windows(monkeypatch):
    monkeypatch.setattr(arrays, "WINDOW", 16)
    for seed in range(100):
        rng = random.Random(seed)
        texts = ["".join(rng.choice("aB é \n\tx") for _ in range(rng.choice((0, 3, 40, 100)))) if rng.random() > 0.1 else None for _ in range(6)]
        w = arrays.Words(*arrays.text_bytes(pa.array(texts, pa.string())))
        got = [[w.raw[w.start[i] : w.end[i]].tobytes() for i in range(w.first[r], w.first[r + 1])] for r in range(6)]
        assert got == [re.findall(rb"[^\x20\x09-\x0D]+", (x or "").encode()) for x in texts]


def test_components(spark):
    rng = random.Random(1)
    edges = [(rng.randrange(80), rng.randrange(80)) for _ in range(50)] + [(i, i + 1) for i in range(100, 140)] + [(None, 3), (4, 4)]
    got = {r["node"]: r["component"] for r in connected_components(spark.createDataFrame(edges, "a long, b long"), "a", "b").collect()}
    parent = {}

    def find(x):
        while parent.setdefault(x, x) != x:
            x = parent[x]
        return x

    for a, b in edges:
        if a is not None and a != b:
            x, y = sorted((find(a), find(b)))
            parent[y] = x
    assert got == {x: find(x) for x in parent}


# --- 1 ---


def test_main_text_held_out_designs():
    model = html_crf.default_field()
    wrong = total = 0
    for page in html_crf.training_pages(120, seed=77):
        got = model.decode(model.scores(html_crf._features(page)))
        wrong += sum(bool(b.label) != bool(g) for b, g in zip(page, got))
        total += len(page)
    assert wrong / total < 0.02


def test_viterbi_and_marginals_against_all_labellings():
    rng = np.random.default_rng(0)
    field = html_crf.Field(step=rng.normal(size=(2, 2)))
    for n in (1, 2, 5):
        scores = rng.normal(size=(n, 2))
        paths = [[(k >> i) & 1 for i in range(n)] for k in range(1 << n)]
        value = np.array([sum(scores[i, y[i]] for i in range(n)) + sum(field.step[a, b] for a, b in zip(y, y[1:])) for y in paths])
        assert field.decode(scores).astype(int).tolist() == paths[int(np.argmax(value))]
        z, one, _ = field._marginals(scores)
        assert np.isclose(z, np.log(np.exp(value).sum()))
        weight = np.exp(value - z)
        assert np.allclose(one[:, 1], [sum(w for w, y in zip(weight, paths) if y[i]) for i in range(n)])


def test_extraction_edges(spark):
    article = "<nav><ul><li><a href=/a>Menu</a></li></ul></nav><article><h1>Title of it</h1><p><b>Bold opening words of this.<br><p>Body &amp; soul  of\n the text, quite long and plain.</p></article><footer>&copy; somebody</footer>"
    pages = [(1, "u", article, 9), (2, None, None, 9), (3, "u", "", 9), (4, "u", "<!-- only --><script>x</script>", 9), (1, "u", article, 9)]
    got = html_crf.extract(spark.createDataFrame(pages, "page_id long, url string, html string, text int")).collect()
    by = {r["page_id"]: r for r in got}
    assert len(got) == 5 and by[2]["text"] == by[3]["text"] == by[4]["text"] == ""
    assert by[1]["text"] == "Title of it Bold opening words of this. Body & soul of the text, quite long and plain." and by[1]["n_chars"] == len(by[1]["text"])
    assert html_crf.extract(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


# --- 2 ---


def test_rules_and_aliases(spark):
    link = '<link rel="canonical" href="{}">'
    pages = [
        (1, "https://A.B.NET/x?y#z", None), (2, "http://example.net/en/1", ""), (3, "http://www.example.com/de/", ""), (4, "http://x.org/fr/q", ""), (5, None, ""), (6, "nourl", ""), (7, "http://x.net", ""),
        (8, "http://alias.info/1", link.format("http://bad.net/page")), (9, "http://alias.info/2", link.format("http://bad.net/page#top")),
        (10, "http://mixed.info/1", link.format("http://example.net/en/7")), (11, "http://mixed.info/2", link.format("http://mixed.info/1")), (12, "http://bad.net/own", link.format("http://mixed.info/2")),
        (13, "http://refresh.info/", '<meta http-equiv="refresh" content="0; url=http://bad.net/page">'),
    ]
    got = {r["page_id"]: r for r in url_rules.judge(spark.createDataFrame(pages, "page_id long, url string, html string")).collect()}
    assert (got[1]["host"], got[1]["path"], got[1]["rule"], got[1]["verdict"]) == ("a.b.net", "/x", "net/", "block")
    assert (got[2]["rule"], got[2]["verdict"]) == ("example.net/en/", "allow")
    assert (got[3]["rule"], got[4]["rule"]) == ("example.com/de/", "org/fr/")
    assert all((got[i]["host"], got[i]["path"], got[i]["rule"], got[i]["verdict"]) == ("", "", None, "allow") for i in (5, 6))
    assert got[7]["rule"] is None and got[7]["verdict"] == "allow"
    assert [got[i]["verdict"] for i in (8, 9, 13)] == ["block"] * 3  # aliases of a blocked page
    assert [got[i]["verdict"] for i in (10, 11)] == ["allow"] * 2 and got[12]["verdict"] == "block"  # an allowed member outweighs
    redirects = spark.createDataFrame([("http://r.info/", "http://bad.net/page")], "source string, target string")
    assert url_rules.judge(spark.createDataFrame([(1, "http://r.info/", None)], "page_id long, url string, html string"), redirects=redirects).first()["verdict"] == "block"


# --- 3 ---


def brute_components(ids, texts, width, num, den):
    sets = {}
    for i, t in zip(ids, texts):
        w = words_of(t)
        sets[i] = {tuple(w[k : k + width]) for k in range(max(1, len(w) - width + 1))} if w else set()
    home = {i: i for i in ids}

    def find(x):
        while home[x] != x:
            x = home[x]
        return x

    for a in ids:
        for b in ids:
            both = len(sets[a] & sets[b])
            if a < b and both and den * both >= num * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                home[y] = x
    return {i: (len(sets[i]), find(i)) for i in ids}


@pytest.mark.parametrize(("width", "num"), [(3, 90), (1, 80), (2, 60)])
def test_similar_components_against_all_pairs(spark, width, num):
    texts = random_texts(width * 100 + num, 90) + EDGE
    ids = list(range(len(texts)))
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_join.similar_components(docs(spark, texts), width, (num, 100)).collect()}
    assert got == brute_components(ids, texts, width, num, 100)


def test_signatures_never_miss_a_pair():
    """Any two sets at the threshold share a signature that is whole on one side."""
    rng = np.random.default_rng(3)
    for num in (60, 80, 90, 95):
        for _ in range(150):
            n = int(rng.integers(2, 120))
            x = np.unique(rng.integers(0, 1 << 63, n).astype(np.uint64) * np.uint64(2) + rng.integers(0, 2, n).astype(np.uint64))
            y = x[rng.permutation(len(x))]
            drop = int(rng.integers(0, max(1, len(x) * (100 - num) // 100) + 1))
            add = rng.integers(0, 1 << 63, int(rng.integers(0, 4))).astype(np.uint64)
            y = np.unique(np.concatenate([y[drop:], add]))
            both = len(np.intersect1d(x, y))
            if not len(y) or 100 * both < num * (len(x) + len(y) - both) or np.array_equal(x, y):
                continue
            row, sig, gone = jaccard_join.signatures(np.concatenate([x, y]), np.array([0, len(x), len(x) + len(y)]), num, 100)
            a, b = ({s for s, r, g in zip(sig, row, gone) if r == k and not g} for k in (0, 1))
            da, db = ({s for s, r, g in zip(sig, row, gone) if r == k and g} for k in (0, 1))
            assert a & b or a & db or b & da


def join_rows(spark, after, condition):
    """Rows that joins with a condition gave, of the executions beyond ``after``; and the last execution's number."""
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    store = spark._jsparkSession.sharedState().statusStore()
    runs, rows, last = store.executionsList(), [], after
    for number in sorted(runs.apply(i).executionId() for i in range(runs.size())):
        last = max(last, number)
        if number <= after:
            continue
        nodes, values = store.planGraph(number).allNodes(), store.executionMetrics(number)
        for node in (nodes.apply(i) for i in range(nodes.size())):
            if "Join" in node.name() and condition in node.desc():
                metrics = [node.metrics().apply(i) for i in range(node.metrics().size())]
                told = [values.get(m.accumulatorId()) for m in metrics if m.name() == "number of output rows"]
                rows += [int(v.get().replace(",", "")) for v in told if v.isDefined()]
    return rows, last


def test_pairs_of_many_blocks_are_met_few_times(spark):
    """Long texts that share hundreds of segments and yet do not link: rows grow with the pairs, not with their segments."""
    rng = random.Random(5)
    base = [f"w{i}" for i in range(2000)]
    texts = [" ".join(f"x{k}x{i}" if rng.random() < 0.1 else w for i, w in enumerate(base)) for k in range(14)]
    texts += [texts[9] + " more", texts[3].replace("w5", "y5")]
    _, last = join_rows(spark, -1, "component_a")
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_join.similar_components(docs(spark, texts), 1, (80, 100)).collect()}
    rows, _ = join_rows(spark, last, "component_a")
    assert got == brute_components(list(range(len(texts))), texts, 1, 80, 100)
    pairs = len(texts) * (len(texts) - 1) // 2
    assert rows and pairs // 2 < sum(rows) < 4 * pairs


def test_repeated_and_null_ids(spark):
    d = docs(spark, ["a b c d e", "a b c d e", "a b c d e", "q r s t"], [7, 7, None, 2])
    got = sorted(((r["doc_id"], r["component_id"]) for r in jaccard_join.similar_components(d).collect()), key=str)
    assert got == sorted([(7, 7), (7, 7), (None, None), (2, 2)], key=str)
    assert jaccard_join.similar_components(docs(spark, [])).count() == 0


# --- 4 ---


def test_shards_round_trip_and_lookup(spark):
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    own = Tokenizer.from_file(path)
    texts = EDGE + ["don't stop,  'S  ", "nbsp  here", "<|endoftext|> plain", "x   y"]
    ids = [5, -3, 1 << 40, 7, 8, 9, 10, 11, 12, 13, 20, 21, 22, None]
    manifest = sstable.write_shards(docs(spark, texts, ids), sstable.new_folder(spark), path)
    got = {r["doc_id"]: r for r in sstable.read_shards(manifest).collect()}
    start = 0
    for doc in sorted(ids, key=lambda x: (x is not None, x or 0)):
        want = np.array([*own.encode(texts[ids.index(doc)] or "", add_special_tokens=False).ids, 0], "<u4")
        assert (got[doc]["start"], got[doc]["n_tokens"], got[doc]["ids_crc32"]) == (start, len(want), zlib.crc32(want.tobytes()))
        start += len(want)
    readers = [sstable.ShardReader(r["path"]) for r in manifest.collect()]
    found = [v for r in readers for v in r.get(1 << 40)]
    assert len(found) == 1 and found[0].tolist() == [*own.encode("   \n\t ", add_special_tokens=False).ids, 0]
    assert not [v for r in readers for v in r.get(999)]
    assert sstable.read_shards(sstable.write_shards(docs(spark, []), sstable.new_folder(spark), path)).count() == 0


def test_blocks_and_sparse_index(tmp_path):
    at = tmp_path / "one.sst"
    rng = np.random.default_rng(0)
    kept = {i: rng.integers(0, 50_000, int(rng.integers(0, 3000))) for i in range(0, 900, 3)}
    with at.open("wb") as f:
        w = sstable.ShardWriter(f, 2)
        for i, v in kept.items():
            w.add(sstable.key_bytes(i), v)
        w.close()
    r = sstable.ShardReader(at.as_uri())
    assert len(r.index) > 5 and r.n == 300
    assert all(np.array_equal(r.get(i)[0], v) for i, v in kept.items()) and all(r.get(i + 1) == [] for i in kept)


# --- 5 ---


def test_media(spark):
    stored = audio.store(docs(spark, EDGE))
    got = {r["doc_id"]: r for r in audio.digests(stored).collect()}
    for i, t in enumerate(EDGE):
        data = (t or "").encode()
        padded = data + b"\0" * (64 if not data else -len(data) % 64)
        r = got[i]
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(data), len(padded), hashlib.sha256(padded).hexdigest(), zlib.crc32(padded[-64:]))
        assert r["media_sha256"] == hashlib.sha256(audio.to_wav(padded)).hexdigest()
    assert got[3]["feature"] == got[5]["feature"] and got[0]["feature"] == got[1]["feature"]
    clips = audio.clip_rows(stored).toArrow()
    tensor = audio.tensor_array(clips.column("clip"))
    assert tensor.type.shape == [audio.CLIP, audio.MELS] and len(tensor) == clips.num_rows
    assert audio.digests(audio.store(docs(spark, []))).count() == 0


def test_all_clips_and_segments_are_stored_and_the_digest_reads_them(spark, tmp_path):
    text = ("a" * 6000 + ("~" * 8 + " " * 8) * 250) * 7
    media = audio.store(docs(spark, [text, "short", None, text]))
    rows = {r["doc_id"]: r for r in audio.store_features(media, str(tmp_path / "features")).collect()}
    read = {r["doc_id"]: r for r in spark.read.parquet(str(tmp_path / "features")).collect()}
    told = {r["doc_id"]: r for r in audio.digests(media).collect()}
    assert sorted(rows) == sorted(told) and len(rows[0]["segments"]) > 4
    for r in media.collect():
        mel, spans, seconds = audio.features(bytes(r["media"]))
        want, times = audio.clips(mel, seconds)
        got = read[r["doc_id"]]
        assert np.array_equal(np.array([c["clip"] for c in got["clips"]], np.float32).reshape(want.shape), want)
        assert [(c["t0"], c["t1"]) for c in got["clips"]] == times and got["n_frames"] == len(mel)
        assert [(c["t0"], c["t1"]) for c in got["segments"]] == [(a * seconds, b * seconds) for a, b in spans]
        d = told[r["doc_id"]]
        assert d["feature"].split(":")[2] == ",".join(f"{a * seconds:.3f}-{b * seconds:.3f}" for a, b in spans) and d["n_segments"] == len(spans)


def test_resampling_keeps_a_low_tone_and_drops_a_high_one():
    t = np.arange(16_000) / 16_000
    low, high = np.sin(2 * np.pi * 440 * t), np.sin(2 * np.pi * 7000 * t)
    assert np.abs(audio.resample(low.astype(np.float32), 1, 2)[500:-500] - np.sin(2 * np.pi * 440 * np.arange(8000) / 8000)[500:-500]).max() < 0.02
    assert np.abs(audio.resample(high.astype(np.float32), 1, 2)[500:-500]).max() < 0.02
    assert len(audio.resample(low.astype(np.float32), 3, 2)) == 24_000


def test_segments_follow_energy():
    mel = np.full((60, audio.MELS), -4.0)
    mel[20:30] += 2
    mel[40:42] += 0.4  # between the thresholds only
    assert audio.energy_segments(mel) == [(20, 30)]


# --- 6 ---


def test_unigram_scores_equal_those_of_all_segmentations(spark):
    v = unigram.Vocabulary(["<unk>", "▁", "▁a", "a", "b", "ab", "▁ab", "ba", "é"] + [f"<0x{i:02X}>" for i in range(256)], np.array([0, -3, -2, -2.5, -2.6, -4, -5.2, -3.9, -6] + [0] * 256, np.float32), np.array([False] + [True] * 8 + [False] * 256), np.arange(9, 265), 0)

    def best(word):
        score = {p.encode(): s for p, s, n in zip(v.pieces, v.score, v.normal) if n}
        table = [0.0] + [-np.inf] * len(word)
        for e in range(1, len(word) + 1):
            for s in range(e):
                piece = word[s:e]
                if piece in score:
                    table[e] = max(table[e], table[s] + score[piece])
                elif len(piece.decode("utf-8", "ignore").encode()) == len(piece) and len(piece.decode()) == 1:
                    table[e] = max(table[e], table[s] + float(v.unknown_score))
        return table[-1]

    rng = random.Random(4)
    words = ["".join(rng.choice("▁abé漢") for _ in range(rng.randint(1, 9))).encode() for _ in range(200)]
    ids, at = v.segment(words)
    for w, a, b in zip(words, at[:-1], at[1:]):
        spelled = [i for i in ids[a:b] if not v.normal[i]]
        total = sum(float(v.score[i]) for i in ids[a:b] if v.normal[i]) + len(bytes(int(v.pieces[i][1:-1], 16) for i in spelled).decode()) * float(v.unknown_score)
        assert np.isclose(total, best(w), atol=1e-4)


def test_unigram_round_trip(spark):
    texts = [*EDGE, "  two  blanks ", "tab\tand\r\nline", "日本語 🙂", "▁marker"]
    got = {r["doc_id"]: r for r in unigram.encode(docs(spark, texts), _tokenizer_assets.path("piece_bpe_32k.model")).collect()}
    assert [i for i, r in got.items() if not r["round_trip"]] == [len(texts) - 1]
    assert got[0]["n_tokens"] == got[1]["n_tokens"] == 0 and got[3]["ids"] == got[5]["ids"]
    assert got[0]["ids_crc32"] == 0 and got[11]["n_bytes_spelled"] > 0
    assert got[3]["ids_crc32"] == zlib.crc32(struct.pack(f"<{len(got[3]['ids'])}I", *got[3]["ids"]))


# --- 7 ---


def test_language_model(spark):
    rng = random.Random(0)
    kinds = {"aa": "abcd", "bb": "wxyz", "cc": "éèçà"}
    rows = [(i, " ".join("".join(rng.choices(kinds[k], k=4)) for _ in range(12)), k) for i, k in enumerate(list(kinds) * 30)]
    rows += [(900, None, "aa"), (901, "1234 !!", "bb"), (902, "abcd", None), (903, "", "cc")]
    table = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    model = langid.Model.train(table.where(~langid.held_out(table["doc_id"])))
    got = {r["doc_id"]: r for r in model.predict(table, "text", ["doc_id", "lang"]).collect()}
    assert all(got[i]["lang_pred"] == k for i, t, k in rows[:90]) and got[902]["lang_pred"] == "aa"
    assert all((got[i]["lang_pred"], got[i]["score"]) == ("und", 0.0) for i in (900, 901, 903))
    assert all(0 <= r["score"] <= 1 for r in got.values())
    none = langid.Model.train(table.where("false"))
    assert {r["lang_pred"] for r in none.predict(table, "text", ["doc_id"]).collect()} == {"und"}


def test_naive_bayes_counts_by_hand():
    words = arrays.Words(*arrays.text_bytes(pa.array(["ab b", "ab"])))
    index, _ = langid._distinct(words)
    owner, bucket = langid._word_grams(words, index, 1 << 16)
    # " ab ": a b | _a ab b_ | _ab ab_ | _ab_ ;  " b ": b | _b b_ | _b_
    assert sorted(Counter(owner.tolist()).values()) == [4, 8] and len(set(bucket.tolist())) == 10


# --- 8 ---


def test_edited_fingerprints(spark):
    texts = EDGE + random_texts(5, 40)
    rng = random.Random(2)
    ids = rng.sample(range(-500, 500), len(texts))
    got = {r["doc_id"]: r for r in merkle.edited_fingerprints(docs(spark, texts, ids)).collect()}
    order = sorted(zip(ids, texts), key=lambda x: -x[0])
    for (i, t), (_, u) in zip(order, order[1:] + order[:1]):
        t, u = t or "", u or ""
        edited = t[: len(t) - len(t) // 2] + u[: len(t) // 2]
        assert (got[i]["n_chars"], got[i]["edited_sha256"]) == (len(t), hashlib.sha256(edited.encode()).hexdigest())
        assert got[i]["near_edited"] == pytest.approx(merkle.likeness(merkle.parse(got[i]["fingerprint"])[1], merkle.parse(got[i]["edited_fingerprint"])[1]))
    plain = {r["doc_id"]: r["fingerprint"] for r in merkle.fingerprints(docs(spark, texts, ids)).collect()}
    assert plain == {i: r["fingerprint"] for i, r in got.items()}
    assert len(set(plain.values())) == len({t or "" for t in texts})
    assert merkle.edited_fingerprints(docs(spark, [])).count() == 0
    one = merkle.edited_fingerprints(docs(spark, ["alone here"])).first()
    assert one["near_next"] == 1.0


def test_branches_locate_edits():
    a, b = "top one\ntop two\n\nlow one\nlow two", "top one\ntop two\n\nlow one\nlow 2"
    fa, fb = (merkle.serialise(merkle.trees(pa.array([t]))[0]) for t in (a, b))
    assert merkle.differing(fa, fb) == [(1, 1)] and merkle.differing(fa, fa) == []
    assert 0.5 < merkle.likeness(merkle.parse(fa)[1], merkle.parse(fb)[1]) < 1


# --- 9 ---


def test_mix_targets(spark):
    rng = random.Random(9)
    rows = [(i, " ".join(["w"] * rng.randint(0, 9)), rng.choice(["s1", "s2", "s3", None]), 3) for i in range(400)] + [(7, "w w", "s1", 3), (None, None, "s9", 3)]
    got = fair_mix.mix(spark.createDataFrame(rows, "doc_id long, text string, source string, bucket int")).toPandas()
    assert len(got) == len(rows) and (got.taken <= 2 * got["size"]).all()
    total = got["size"].sum()
    by = got.fillna({"source": "~"}).groupby("source").agg(size=("size", "sum"), target=("target", "first"), taken=("taken", "sum"), ss=("source_size", "first"))
    assert (by["size"] == by.ss).all() and abs(by.target.sum() - 1.5 * total) < 1e-6 and (by.target <= 2 * by.ss).all()
    assert ((by.taken - by.target).abs() <= 20).all() and by.taken.sum() <= 1.5 * total
    again = fair_mix.mix(spark.createDataFrame(rows[::-1], "doc_id long, text string, source string, bucket int")).toPandas()
    assert sorted(map(str, again[["doc_id", "taken"]].values.tolist())) == sorted(map(str, got[["doc_id", "taken"]].values.tolist()))
    assert fair_mix.mix(spark.createDataFrame([], "doc_id long, text string, source string")).count() == 0


# --- 10 ---


def test_cross_entropy_difference_prefers_the_target(spark):
    rng = random.Random(1)
    rows = [(i, " ".join(rng.choices(("red green blue".split(), "one two three".split())[i % 2], k=30))) for i in range(80)] + [(100, None), (101, "")]
    table = spark.createDataFrame(rows, "doc_id long, text string")
    got = lm_diff.cross_entropy_difference(table, spark.range(0, 40, 2).toDF("doc_id")).toPandas().set_index("doc_id")
    assert got.score[[41, 43, 61]].min() > got.score[[40, 42, 60]].max()
    assert got.loc[100].isna().tolist()[1:] == [True] * 3 and got.n_tokens[101] == 0


def test_losses_by_hand():
    counts = lm_diff.NGrams(np.array([3.0, 1.0, 0, 0]), np.array([2.0, 2.0, 0, 0]), np.array([2.0, 0, 0, 0]))
    got = counts.losses(np.array([0]), np.array([1]), np.array([0]), trust=4.0)
    assert np.isclose(got[0], -np.log((2 + 4 * (4 / 8)) / (2 + 4)))


def test_cross_entropy_difference_counts_every_ngram_exactly(spark):
    rng = random.Random(2)
    rows = [(i, " ".join(f"w{rng.randrange(3000)}" for _ in range(rng.randrange(400)))) for i in range(600)] + [(None, "w1 w2"), (7, "w1 w2"), (601, None)]
    target = set(range(0, 600, 3))
    table = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    got = lm_diff.cross_entropy_difference(table, spark.createDataFrame([(i,) for i in [*target, None, 3]], "i long")).collect()
    counts = [[Counter(), Counter(), Counter()] for _ in range(2)]
    pairs = lambda t: list(zip([None, *t.split()[:-1]], t.split())) if t else []
    for i, t in rows:
        for uni, ctx, two in counts if i in target else counts[1:]:
            uni.update(w for _, w in pairs(t)), ctx.update(b for b, _ in pairs(t)), two.update(pairs(t))
    words = len(counts[1][0])
    want = []
    for i, t in rows:
        loss = [None, None]
        if t and t.split():
            loss = [np.mean([-np.log((two[b, w] + 4 * (uni[w] + 1) / (uni.total() + words)) / (ctx[b] + 4)) for b, w in pairs(t)]) for uni, ctx, two in counts]
        want.append((-1 if i is None else i, len(pairs(t)), *loss))
    order = lambda r: (r[0], r[1])
    for g, w in zip(sorted(((-1 if r[0] is None else r[0], *r[1:4]) for r in got), key=order), sorted(want, key=order), strict=True):
        assert g[:2] == w[:2] and (g[2:] == (None, None) == w[2:] or np.allclose(g[2:], w[2:], atol=1e-9))


# --- pipeline ---


def test_pipeline_stages(spark, tmp_path):
    pipeline = pytest.importorskip("corpus_pipeline")
    rng = random.Random(6)
    rows = []
    for i in range(40):
        text = " ".join("".join(rng.choices("abcdefgh" if i % 2 else "stuvwxyz", k=rng.randint(2, 6))) for _ in range(40))
        rows.append((i, text, "en" if i % 2 else "de", f"s{i % 3}", len(text)))
    rows += [(100, rows[4][1], "de", "s1", 1), (101, rows[5][1] + " tail", "en", "s2", 1), (102, "123 456", None, "s1", 7), (103, None, "en", None, None), (5, rows[5][1], "en", "s2", 1)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(str(tmp_path / "documents.parquet"))
    table = spark.read.parquet(str(tmp_path / "documents.parquet"))
    kept = pipeline.identify_language(spark, table, str(tmp_path))
    assert kept.columns == table.columns and sorted(r["doc_id"] for r in kept.collect()) == sorted([*range(40), 5, 100, 101])
    single = pipeline.drop_near_duplicates(spark, kept, str(tmp_path))
    assert single.columns == table.columns and sorted(r["doc_id"] for r in single.collect()) == list(range(40))
    mixed = pipeline.mix_sources(spark, single, str(tmp_path))
    assert mixed.columns == table.columns and max(Counter(r["doc_id"] for r in mixed.collect()).values()) <= 2
    out = pipeline.run(spark, str(tmp_path))
    assert Counter(r["doc_id"] for r in out.collect()) == Counter(r["doc_id"] for r in mixed.collect())
    assert out.where("not round_trip").count() == 0
