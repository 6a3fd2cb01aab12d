"""Operators against brute force, on small fixtures and the smallest tables."""

import hashlib
import itertools
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from seriesmend.llm import langid, lm_score, mixing, near_dedup, packing, pii, quality, token_store, topk, toxicity
from seriesmend.llm.common import hash_strings, split_words, table

WORD = re.compile(r"[^\x20\x09-\x0D]+")
DOC = "doc_id long, text string, lang string, source string, n_chars long, shard int, base string"


def frame(spark, texts, start=0):
    """Documents with awkward extra columns (names that operators also use)."""
    return spark.createDataFrame([(start + i, t, "en", "s0", len(t or ""), 1, "x") for i, t in enumerate(texts)], DOC)


@pytest.fixture(scope="module")
def docs(spark, sf):
    return table(spark, sf, "documents").cache()


@pytest.fixture(scope="module")
def texts(docs):
    return {r["doc_id"]: r["text"] for r in docs.select("doc_id", "text").collect()}


AWKWARD = [None, "", "   \n\t", "one", "one two", "a" * 50_000, "x y " * 3000, "ünïcode Straße ΣΑΣ 🙂 ok", "dup line\ndup line\n\ndup line", "dup line\ndup line\n\ndup line"]


# ---- words ----


def test_split_words_matches_the_pattern():
    cases = [*AWKWARD, "\x0b a\x0cb\r\nc ", " x y"]
    off, codes, vocab = split_words(pa.array(cases, pa.string()))
    v = vocab.to_pylist()
    for i, t in enumerate(cases):
        assert [v[c] for c in codes[off[i] : off[i + 1]]] == WORD.findall(t or "")
    assert len(set(hash_strings(vocab).tolist())) == len(v)
    part, c, some = split_words(pa.array([*cases, *cases], pa.string()).slice(3, len(cases)), lower=True)
    assert [some[int(k)].as_py() for k in c] == [w for t in [*cases, *cases][3 : 3 + len(cases)] for w in WORD.findall((t or "").translate({k: k + 32 for k in range(65, 91)}))]


# ---- 1 scoring ----


def backoff_by_hand(texts, order, discount=0.4):
    words = [[w.translate({c: c + 32 for c in range(65, 91)}) for w in WORD.findall(t or "")] for t in texts]
    count = [Counter(tuple(w[i : i + n]) for w in words for i in range(len(w) - n + 1)) for n in range(1, order + 1)]
    total = sum(map(len, words))
    out = []
    for w in words:
        own = [Counter(tuple(w[i : i + n]) for i in range(len(w) - n + 1)) for n in range(1, order + 1)]
        c = lambda g: count[len(g) - 1][g] - own[len(g) - 1][g]  # noqa: B023, E731
        s = 0.0
        for i in range(len(w)):
            p = (c((w[i],)) or 0.5) / max(total - len(w), 1)
            for n in range(2, min(order, i + 1) + 1):
                g = tuple(w[i - n + 1 : i + 1])
                p = c(g) / max(c(g[:-1]), 1) if c(g) > 0 else discount * p
            s += np.log10(p)
        out.append((len(w), s))
    return out


@pytest.mark.parametrize("order", [1, 2, 3])
def test_lm_score(spark, order):
    cases = ["the cat sat on the mat", "the cat sat on a hat", "The dog sat", "zebra", "", None, "the cat sat on the mat"]
    got = {r["doc_id"]: r for r in lm_score.score(frame(spark, cases), order=order).collect()}
    for i, (n, s) in enumerate(backoff_by_hand(cases, order)):
        assert got[i]["n_tokens"] == n and got[i]["logprob"] == pytest.approx(s, abs=1e-9)
    assert got[4]["score"] is None
    assert lm_score.score(frame(spark, ["x"]).limit(0)).count() == 0


# ---- 2 personal data ----

PATTERNS = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def luhn(d):
    return sum(x if i % 2 == 0 else (2 * x - 9 if x > 4 else 2 * x) for i, x in enumerate(int(c) for c in reversed(d))) % 10 == 0


def base_by_hand(text):
    spans = []
    for k, (kind, p) in enumerate(PATTERNS.items()):
        for m in re.finditer(p, text or ""):
            d = re.sub("[^0-9]", "", m.group())
            ok = {"email": lambda: True, "ip": lambda m=m: all(int(x) <= 255 for x in m.group().split(".")), "card": lambda d=d: 14 <= len(d) <= 19 and luhn(d), "phone": lambda d=d: 10 <= len(d) <= 15}[kind]()
            if ok:
                spans.append((m.start(), k, m.end(), kind))
    return sorted(spans)


HARD = [
    "a@b.c_d@e.fg x@y.z.1-2..q a@@b.c .%@-.-", "1.2.3.4.5.6.7.8 300.1.1.1 01.002.0003.4 1.2.3", "4111 1111 1111 1111 4111-1111-1111-1112 4111  1111", "+1 (017) 555-7713 +49 30 1234567. +1+2 345 678 90 12 34",
    "é+1 (017) 555-7713 🙂 a.b@c.de 🙂 4111111111111111", "9" * 3000, "1-" * 3000 + "1", "a." * 3000 + "@x.y", "+1" + "0 " * 300 + "1", "@" * 500, "x@" + "a." * 2000, "1." * 3000,
]


def test_pii_base(spark, docs, texts):
    cases = dict(enumerate([*HARD, *AWKWARD])) | {1000 + k: v for k, v in texts.items()}
    d = spark.createDataFrame(list(cases.items()), "doc_id long, text string")
    rows = pii.find_pii(d).collect()
    assert len(rows) == len(cases)
    for r in rows:
        want = base_by_hand(cases[r["doc_id"]])
        joined = ",".join(f"{kind}:{a}:{b}" for a, _, b, kind in want)
        assert r["base_sha256"] == hashlib.sha256(joined.encode()).hexdigest(), (cases[r["doc_id"]] or "")[:80]
        assert [r[f"n_{k}"] for k in PATTERNS] == [sum(s[3] == k for s in want) for k in PATTERNS]
        assert set(filter(None, joined.split(","))) <= set(r["spans"].split(","))


def test_pii_model_finds_formats_and_calibrates(spark, docs):
    model = pii.fit(table(spark, "/root/testdata/sf0.01", "documents"))
    assert model.trees and all(0.5 <= t <= 1 for t in model.thresholds.values())
    assert pii.fit(docs.limit(0)).trees == []


def test_pii_thresholds_cover_all_documents(spark):
    """61 documents with candidates among 6,000 without any; the last one matches no base pattern."""
    told = [f"please mail a{i}@b.cd now" for i in range(10, 60)] + [f"please mail b{i}@herd now" for i in range(10, 20)]
    d = frame(spark, ["nothing to see"] * 6000 + told + ["please mail jörg@büro.de now"])
    assert 0 in pii.fit(d).thresholds
    got = {r["doc_id"]: r["spans"] for r in pii.find_pii(d).collect()}
    assert got[6060] == "email:12:24" and got[6000] == "email:12:20" and not any(got[i] for i in (0, *range(6050, 6060)))


def test_pii_redaction(spark):
    d = frame(spark, ["mail a@b.cd now", None, "ip 1.2.3.4, +1 (017) 555-7713!", ""])
    got = {r["doc_id"]: r for r in pii.redact(d).collect()}
    assert got[0]["text"] == "mail [EMAIL] now" and got[1]["text"] is None and got[3]["text"] == ""
    assert got[2]["text"] == "ip [IP], [PHONE]!" and pii.redact(d).columns == d.columns


# ---- 3 packing ----


def best_fit_by_hand(lengths, cap):
    rooms = []
    for n in sorted(lengths, reverse=True):
        fit = [r for r in rooms if r >= n]
        if fit:
            rooms.remove(min(fit))
            rooms.append(min(fit) - n)
        else:
            rooms.append(cap - n)
    return sorted(rooms)


def test_plan_is_best_fit_decreasing():
    rng = np.random.default_rng(0)
    for _ in range(30):
        lengths = rng.integers(1, 65, rng.integers(1, 200)).tolist()
        runs, bins = packing.plan_bins(Counter(lengths), (64,), 0)
        assert sorted(64 - used for _, n, _, used in bins for _ in range(n)) == best_fit_by_hand(lengths, 64)
        for caps in ((64,), (16, 32, 64)):
            runs, bins = packing.plan_bins(Counter(lengths), caps)
            used, seen = Counter(), Counter()
            for length, first, n, bin_from, per, slot, cap in runs:
                assert seen[length] == first
                seen[length] += n
                for i in range(n):
                    used[bin_from + i // per] += length
                    assert slot + (i % per + 1) * length <= cap
            size = {b + i: (cap, u) for b, n, cap, u in bins for i in range(n)}
            assert seen == Counter(lengths) and {b: u for b, (_, u) in size.items()} == used
            assert all(cap == min(c for c in caps if c >= u) for cap, u in size.values())


def test_pack(spark, docs, texts):
    rows = packing.pack(docs, packing.word_count()).collect()
    whole, bins = Counter(), {}
    for r in rows:
        whole[r["doc_id"]] += r["length"]
        if r["bin_id"] is not None:
            bins.setdefault((r["bin_id"], r["capacity"]), []).append((r["bin_offset"], r["length"]))
    assert whole == {k: len(WORD.findall(t)) for k, t in texts.items()} and len({b for b, _ in bins}) == len(bins)
    for (_, cap), inside in bins.items():
        end = 0
        for at, n in sorted(inside):
            assert at == end
            end += n
        assert end <= cap
    used, room = sum(whole.values()), sum(c for _, c in bins)
    assert used / room > 0.95
    odd = packing.pack(frame(spark, AWKWARD), packing.word_count()).collect()
    assert {r["doc_id"] for r in odd} == set(range(len(AWKWARD)))
    assert packing.pack(docs.limit(0), packing.word_count()).count() == 0


# ---- 4 search ----


def test_slices_add_and_select():
    rng = np.random.default_rng(1)
    rows, q = rng.integers(-40, 40, (300, 9)), rng.integers(-30, 30, 9)
    block = topk.BitSlicedBlock(np.arange(300), rows)
    score = rows @ q
    best = np.lexsort((np.arange(300), -score))[:7]
    assert set(best) <= set(block.top(q, 7))
    full = (1 << 300) - 1
    total = topk.subtract_slices(topk.add_slices({0: [5, 3, 1], 2: [4]}), topk.add_slices({1: [1]}), full)
    want = [1 + 1 + 1 - 2, 1, 1 + 4]
    for row, w in enumerate(want):
        bits = [(s >> row) & 1 for s in total]
        assert sum(b << i for i, b in enumerate(bits[:-1])) - (bits[-1] << (len(bits) - 1)) == w


def test_top_k_edges(spark):
    rows = [(i, [float(i % 7) / 8, -0.5, 1.0 / (i + 1)], 0) for i in range(90)] + [(200, None, 0), (220, [1.0, None, 0.0], 0), (240, [float("nan"), 0.0, 0.0], 0), (260, [0.25], 0), (40, [0.1, 0.1, 0.1], 0)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, block int")
    got = topk.top_k(df, F.expr("vec_id % 20 = 0"), k=5, block_rows=16).collect()
    clean = [(i, np.floor(64 * np.array([*np.float32(v).astype(float), 0, 0][:3])).astype(int)) for i, v, _ in rows if v is not None and None not in v and np.isfinite(v).all()]
    for r in {g["query_id"] for g in got} - {40}:
        q = next(v for i, v in clean if i == r)
        want = sorted(((-int(v @ q), i) for i, v in clean if i != r))[:5]
        assert sorted((g["rank"], g["vec_id"], g["score"]) for g in got if g["query_id"] == r) == [(k + 1, i, -s) for k, (s, i) in enumerate(want)]
    assert not {200, 220, 240} & {g["query_id"] for g in got} and 260 in {g["query_id"] for g in got}
    assert topk.top_k(df.limit(0), F.expr("vec_id % 20 = 0")).count() == 0


# ---- 5 near duplicates ----


def shingle_set(t, w):
    words = [x.translate({c: c + 32 for c in range(65, 91)}) for x in WORD.findall(t or "")]
    return {tuple(words[i : i + w]) for i in range(len(words) - w + 1)} if len(words) >= w else ({tuple(words)} if words else set())


def components_by_hand(texts, w, percent=80):
    sets = {k: shingle_set(t, w) for k, t in texts.items()}
    root = {k: k for k in texts}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in itertools.combinations(sorted(texts), 2):
        both = len(sets[a] & sets[b])
        if sets[a] and sets[b] and 100 * both >= percent * (len(sets[a]) + len(sets[b]) - both):
            x, y = sorted((find(a), find(b)))
            root[y] = x
    return {k: (len(sets[k]), find(k)) for k in texts}


@pytest.mark.parametrize("w", [2, 5])
def test_near_duplicates(spark, w):
    rng = np.random.default_rng(w)
    base = [f"w{i}" for i in rng.integers(0, 300, 90)]
    cases = list(AWKWARD)
    for _ in range(120):  # near copies of one text whose links form chains
        t = list(base)
        for _ in range(rng.integers(0, 9)):
            t[rng.integers(0, len(t))] = f"n{rng.integers(0, 10**6)}"
        cases.append(" ".join(t))
    cases += cases[-3:] + ["ONE two", "One Two", "one\ttwo"]
    cases += [" ".join(f"v{x}" for x in rng.integers(0, 5000, 40)) for _ in range(50)]
    order = rng.permutation(len(cases))
    d = spark.createDataFrame([(int(i), cases[i], "clash", b"clash") for i in order], "doc_id long, text string, component string, set_key binary")
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near_dedup.near_duplicates(d, w).collect()}
    assert got == components_by_hand(dict(enumerate(cases)), w)


def test_near_duplicate_rows_and_empty(spark, docs):
    d = spark.createDataFrame([(1, "a b c"), (1, "a b c"), (2, "a b c"), (None, "a b c"), (3, None), (4, None)], "doc_id long, text string")
    got = sorted((r["doc_id"] or -1, r["component_id"] or -1, r["kept"]) for r in near_dedup.near_duplicates(d, 2).collect())
    assert got == [(-1, -1, True), (1, 1, True), (1, 1, True), (2, 1, False), (3, 3, True), (4, 4, True)]
    assert sorted(r[0] or -1 for r in near_dedup.drop_near_duplicates(d, 2).collect()) == [-1, 1, 3, 4]
    assert near_dedup.near_duplicates(docs.limit(0)).count() == 0


def test_components_of_a_long_path(spark):
    n = 60
    e = spark.createDataFrame([((i * 37) % n, ((i + 1) * 37) % n) for i in range(n - 1)] + [(100, 101)], "a long, b long")
    got = {r["id"]: r["component"] for r in near_dedup.connected_components(e).collect()}
    assert got == {**dict.fromkeys(range(n), 0), 100: 100, 101: 100}


# ---- 6 quality ----


def quality_by_hand(t):
    t = t or ""
    w = WORD.findall(t)
    win = [tuple(w[i : i + 3]) for i in range(len(w) - 2)]
    c = Counter(win)
    cover = {j for i, x in enumerate(win) if c[x] > 1 for j in (i, i + 1, i + 2)}
    lines = [x for x in t.split("\n") if WORD.search(x)]
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), len(cover)


def test_quality(spark, texts):
    cases = dict(enumerate(AWKWARD)) | {100 + k: v for k, v in texts.items()}
    d = spark.createDataFrame([(k, v, "en", 1) for k, v in cases.items()], "doc_id long, text string, lang string, keys int")
    rows = quality.quality(d).collect()
    assert len(rows) == len(cases)
    for r in rows:
        want = quality_by_hand(cases[r["doc_id"]])
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == want
        assert r["base_failed"] == (want[0] < 50 or 100 * want[4] > 50 * want[0]) and not (r["kept"] and r["base_failed"])
    assert quality.quality(d.limit(0)).count() == 0


def test_quality_tells_prose_from_junk(docs, spark):
    rows = quality.quality(docs.select("doc_id", "text", "lang")).collect()
    sound = [r for r in rows if not r["base_failed"]]
    assert sum(r["kept"] for r in sound) >= 0.8 * len(sound)
    junk = spark.createDataFrame([(-1, "#$%& 0x9f 12345 %%%% " * 40 + " ".join(f"{i}${i}#" for i in range(300)), None)], "doc_id long, text string, lang string")
    assert [r["kept"] for r in quality.quality(docs.select("doc_id", "text", "lang").union(junk)).where("doc_id = -1").collect()] == [False]


def test_quality_fails_texts_without_common_words(docs, spark):
    """Junk of ordinary characters, with the letters and marks of prose: only the words tell."""
    rng = np.random.default_rng(4)
    junk = " ".join("".join(rng.choice(list("etaoinshrdlu"), 5)) + ("." if i % 12 == 11 else "") for i in range(200))
    d = docs.select("doc_id", "text", "lang").union(spark.createDataFrame([(-1, junk, None)], "doc_id long, text string, lang string"))
    got = quality.quality(d).where("doc_id = -1").first()
    assert not got["base_failed"] and got["char_js"] <= 0.35 and not got["kept"]


def test_js_distance(spark):
    p, q = [3.0, 1.0, 0.0], [1.0, 1.0, 2.0]
    a, b = np.array(p) / 4, np.array(q) / 4
    m = (a + b) / 2
    kl = lambda x: sum(u * np.log2(u / v) for u, v in zip(x, m, strict=True) if u > 0)
    got = spark.range(1).select(F.expr(quality.js_sql("array(3D, 1D, 0D)", "array(1D, 1D, 2D)"))).first()[0]
    assert got == pytest.approx(np.sqrt((kl(a) + kl(b)) / 2))


# ---- 7 toxicity ----


def test_toxicity_held_out(spark):
    sf = "/root/testdata/sf0.1"  # half of sf0.01's labels hold about 20 toxic documents, too few to learn four languages from
    docs, labels = table(spark, sf, "documents"), table(spark, sf, "labels")
    train = labels.where("doc_id % 2 = 0")
    got = {r["doc_id"]: r for r in toxicity.severity(docs, train).collect()}
    test = [(got[r["doc_id"]], r["toxic"]) for r in labels.where("doc_id % 2 = 1").collect()]
    right = np.mean([g["toxic"] == bool(t) for g, t in test])
    assert right >= 0.97
    assert all(0 <= g["p_toxic"] <= g["severity"] <= 2 for g, _ in test)


def test_ordinal_fit_orders_grades():
    rng = np.random.default_rng(0)
    x = rng.integers(0, 3, (900, 3)).astype(float)
    z = x @ [1.5, -1.0, 0.0] + rng.logistic(size=900)
    w, cuts = toxicity.fit_cumulative_link(x, np.digitize(z, [0.5, 2.0]), l2=1e-4)
    assert np.allclose(w, [1.5, -1, 0], atol=0.35) and np.allclose(cuts, [0.5, 2.0], atol=0.4) and (np.diff(cuts) > 0).all()


def test_toxicity_edges(spark):
    d = frame(spark, AWKWARD)
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    rows = toxicity.severity(d, none).collect()
    assert len(rows) == len(AWKWARD) and not any(r["toxic"] for r in rows)
    assert toxicity.drop_toxic(d, none).count() == len(AWKWARD) and toxicity.drop_toxic(d, none).columns == d.columns
    one = spark.createDataFrame([(1, 1, None), (2, 1, 1)], "doc_id long, quality int, toxic int")
    assert toxicity.severity(d.limit(0), one).count() == 0


# ---- 8 mixing ----


def test_mixing_meets_targets(spark):
    rng = np.random.default_rng(2)
    rows = [(i, " ".join(f"{'abc'[i % 3 if i % 2 else 0]}{x}" for x in rng.integers(0, 30, 20 + i % 50)), "abc"[i % 3 if i % 2 else 0]) for i in range(600)] + [(700, None, "a"), (701, "", None), (702, "a1 a2 a3", None)]
    d = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = {r["doc_id"]: r for r in mixing.mix(d, targets={"a": 0.3, "b": 0.4, "c": 0.3}, trust=1.0).collect()}
    total = Counter()
    for i, _, s in rows[:600]:
        total[s] += got[i]["rate"] * got[i]["tokens"]
    n = sum(r["tokens"] for r in got.values())
    for s, t in {"a": 0.3, "b": 0.4, "c": 0.3}.items():
        assert total[s] / n == pytest.approx(t, abs=0.01)
    assert got[700]["copies"] == 1 and got[701]["rate"] == 1.0 and all(0 <= r["rate"] <= 4 for r in got.values())
    assert abs(sum(r["copies"] * r["tokens"] for r in got.values()) / n - 1) < 0.1
    out = mixing.apply_mix(d, targets={"a": 0.3, "b": 0.4, "c": 0.3})
    assert out.columns == d.columns and out.count() == sum(r["copies"] for r in mixing.mix(d, targets={"a": 0.3, "b": 0.4, "c": 0.3}).collect())


def test_mixing_meets_targets_of_small_domains(spark):
    """A domain of 2 % of the tokens needs rate 25; one without a text cannot be met and is named."""
    rows = [(i, " ".join(f"{'b' if i % 50 == 0 else 'a'}{x}" for x in range(30)), "b" if i % 50 == 0 else "a") for i in range(600)]
    d = spark.createDataFrame(rows + [(700, None, "c")], "doc_id long, text string, source string")
    got = mixing.mix(d, targets={"a": 0.5, "b": 0.5}, trust=1.0).where("tokens > 0").collect()
    share = sum(r["rate"] * r["tokens"] for r in got if r["doc_id"] % 50 == 0) / sum(r["tokens"] for r in got)
    assert share == pytest.approx(0.5, abs=0.005) and {r["unmet"] for r in got} == {""}
    assert "c:-1.0000" in mixing.mix(d, targets={"a": 0.4, "b": 0.4, "c": 0.2}, trust=1.0).first()["unmet"]


def test_mixing_edges(spark):
    d = frame(spark, AWKWARD)
    assert [r["copies"] for r in mixing.mix(d.withColumn("source", F.lit(None).cast("string"))).collect()] == [1] * len(AWKWARD)
    assert mixing.mix(d).count() == len(AWKWARD) and mixing.mix(d.limit(0)).count() == 0


# ---- 9 token store ----


@pytest.fixture(scope="module")
def path():
    from seriesmend import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def ids_by_hand(path, text):
    return [*token_store.encoder(path).whole.encode(text or "", add_special_tokens=False).ids, token_store.END_ID]


ODD_TEXTS = ["it's WE'LL they've 'S I'M", "<|endoftext|> a<|startoftext|>b <|endof", "naïve Éçole ÀÉÎ ÿ ß ſ İ ı", "é àb ﬁ  x y\u0085z", "中文字 かな 🙂👍🏽 ﷺ", "1234 5.6 --- ...!!! a_b __ x²½", "ǅ ΣΑΣ ς ​ ﻿ ­", "\x1c\x1d a\x00b", "»«¡¿ª°·µ"]


def test_words_encode_side_by_side(path):
    """Short pieces are merged in matrices, not one by one in the model, and give the model's ids."""
    rng = np.random.default_rng(5)
    signs = [*map(chr, [*range(33, 127), *range(0xA1, 0xAD), *range(0xAE, 0x100)]), *"aeiouthnrs''''0123²½ÀÉ"]
    words = {"".join(rng.choice(signs, n)) for n in rng.integers(1, 60, 4000)} | {"ab" * n for n in range(1, 60)} | {"é" * n for n in range(1, 60)}
    words |= {w for t in ODD_TEXTS for w in t.split()} | {"it's", "'S'S", "we'LL've", "!'s", "1'd", "''ve"}
    words = sorted(w for w in words if w.split() == [w])
    encode = token_store.WordEncoder(path)
    ids, size = encode(pa.array(words, pa.large_string()))
    ends = np.cumsum(size)
    for w, end, n in zip(words, ends.tolist(), size.tolist(), strict=True):
        assert ids[end - n : end].tolist() == encode.whole.encode(w, add_special_tokens=False).ids, w
    assert all(len(p.encode()) > 64 for p in encode.known) and [len(x) for x in encode(pa.array([], pa.large_string()))] == [0, 0]
    encode.merges, encode.latin = None, False  # as for a file whose model or split has more to it
    assert all((a == b).all() for a, b in zip((ids, size), encode(pa.array(words, pa.large_string())), strict=True))


def test_store_round_trip(spark, texts, path):
    cases = dict(enumerate([*ODD_TEXTS, *AWKWARD])) | {100 + k: t for k, t in itertools.islice(texts.items(), 80)} | {-5: "the same text " * 400, 9999: "the same text " * 400}
    d = spark.createDataFrame([(k, t, "z", 3) for k, t in cases.items()], "doc_id long, text string, hash string, seq int").repartition(5)
    folder = token_store.write_store(d, path)
    want, start = {}, 0
    for k in sorted(cases):
        ids = ids_by_hand(path, cases[k])
        want[k] = (start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        start += len(ids)
    assert {r["doc_id"]: (r["start"], r["n_tokens"], r["ids_crc32"]) for r in token_store.read_back(spark, folder).collect()} == want
    whole = {r["doc_id"]: r["ids"] for r in token_store.restore(spark, folder).collect()}
    assert all(whole[k] == ids_by_hand(path, t) for k, t in cases.items())
    store = token_store.chunks(spark, folder).collect()
    assert len({r["hash"] for r in store}) == len(store) < token_store.recipes(spark, folder).count()
    order = [r["doc_id"] for r in token_store.recipes(spark, folder).orderBy("start", "seq").collect()]
    assert order == sorted(order)
    root = token_store.merkle_root(spark, folder)
    assert root and len(root) == 64
    again = token_store.write_store(d.repartition(2), path)
    assert token_store.merkle_root(spark, again) == root


def test_store_encodes_without_the_model(path):
    """Short pieces of a store's texts never go through the model one by one."""
    encode = token_store.encoder(path)
    encode.known.clear()
    texts = pa.array(["it's naïve, isn't it? 12²", None, "Éçole " * 40 + "x" * 70])
    got = [ids[a:b].tolist() for _, off, ids in token_store.encode_texts(texts, path) for a, b in zip(off[:-1], off[1:], strict=True)]
    assert got == [ids_by_hand(path, t) for t in texts.to_pylist()] and list(encode.known) == ["x" * 70]


def test_store_repeats_and_empty(spark, path):
    d = spark.createDataFrame([(3, "a b"), (3, "a b"), (3, "c"), (None, None)], "doc_id long, text string")
    rows = sorted((r["start"], r["doc_id"] or -1, r["n_tokens"]) for r in token_store.read_back(spark, token_store.write_store(d, path)).collect())
    assert [r[1] for r in rows] == [-1, 3, 3, 3] and rows[0] == (0, -1, 1) and sum(r[2] for r in rows) == 1 + 3 + 3 + 2
    assert token_store.read_back(spark, token_store.write_store(d.limit(0), path)).count() == 0


def test_cut_points():
    ids = np.random.default_rng(0).integers(0, 40000, 5000).astype(np.uint32)
    cut = token_store.cut_points(ids, 256, 32, 1024)
    assert cut[-1] == 5000 and all(0 < b - a <= 1024 for a, b in zip([0, *cut], cut, strict=False))
    moved = token_store.cut_points(np.concatenate([ids[:100], ids]), 256, 32, 1024)
    assert len({c + 100 for c in cut} & set(moved)) > len(cut) // 2


# ---- 10 language ----


def test_language_held_out(spark):
    docs = table(spark, "/root/testdata/sf0.01", "documents")
    rows = langid.identify(docs).join(docs.select("doc_id", "lang", "text"), "doc_id").collect()
    for r in rows:
        assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) and 0 <= r["score"] <= 1
    held = [r for r in rows if r["held_out"] and len(r["text"]) > 60]
    assert np.mean([r["lang_pred"] == r["lang"] for r in held]) >= 0.97


def test_language_edges(spark):
    d = frame(spark, AWKWARD).withColumn("lang", F.expr("CASE WHEN doc_id % 2 = 0 THEN 'aa' ELSE 'bb' END"))
    got = {r["doc_id"]: r["lang_pred"] for r in langid.identify(d).collect()}
    assert [got[i] for i in (0, 1, 2)] == ["und"] * 3 and set(got.values()) <= {"aa", "bb", "und"}
    none = langid.identify(d.withColumn("lang", F.lit(None).cast("string"))).collect()
    assert {r["lang_pred"] for r in none} == {"und"} and langid.identify(d.limit(0)).count() == 0
    for k in (2, 3, 4, 5, 9):
        code = langid.codewords(k)
        assert len({tuple(c) for c in code}) == k


# ---- second round: methods shown to decide, edges, tampering ----


def test_near_duplicates_of_families_that_share_a_passage(spark):
    """Families of near copies around a passage that all of them hold: hubs, second hubs, and the
    overlap join all have work to do, and no link is lost."""
    rng = np.random.default_rng(11)
    passage, cases = [f"p{i}" for i in range(60)], []
    for f in range(6):
        own = [f"f{f}w{i}" for i in range(rng.integers(5, 60))]
        for _ in range(rng.integers(4, 22)):
            t = passage + own
            for _ in range(rng.integers(0, 14)):
                t[rng.integers(0, len(t))] = f"x{rng.integers(0, 40)}"
            cases.append(" ".join(t))
    cases += [" ".join(passage + [f"z{i}_{j}" for j in range(45)]) for i in range(25)]
    d = spark.createDataFrame(list(enumerate(cases)), "doc_id long, text string")
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near_dedup.near_duplicates(d, 2).collect()}
    want = components_by_hand(dict(enumerate(cases)), 2)
    assert got == want and len({c for _, c in want.values()}) > 10


def test_top_k_of_an_id_with_two_vectors(spark):
    rows = [(i, [float(i % 5), 1.0]) for i in range(1, 30)] + [(40, [1.0, 0.0]), (40, [-1.0, 0.0]), (40, [-1.0, 0.0])]
    got = topk.top_k(spark.createDataFrame(rows, "vec_id long, embedding array<float>"), F.expr("vec_id = 40"), k=3).collect()
    want = []
    for q in (64, -64):
        best = sorted((-q * int(64 * v[0]), i) for i, v in rows if i != 40)[:3]
        want += [(r + 1, i, -s) for r, (s, i) in enumerate(best)]
    assert sorted((g["rank"], g["vec_id"], g["score"]) for g in got) == sorted(want)


def test_pii_labels_come_from_evidence(spark):
    """Format and check sums label candidates; the base patterns are not asked."""
    cases = {
        "number": {"4111111111111111": 1.0, "4111111111111112": 0.0, "+49 30 1234567": 1.0, "+0 30 1234567": 0.0, "12.34.56.78": 1.0, "12.34.56.789": 0.0, "12 34 56 7": 0.0, "030 1234 5678": None},
        "address": {"a.b@c.de": 1.0, "a@herd": 0.0, "jörg@büro.de": None},
        "key": {"a" * 20 + "1": 0.0, "page-12-of-the-report": 0.0},
    }
    for name, texts in cases.items():
        for text, want in texts.items():
            d = spark.createDataFrame([(0, text)], "doc_id long, text string")
            cand = pii.with_candidates(d, labelled=True).first()["cand"]
            mine = [c["label"] for c in cand if c["g"] == list(pii.GENERATORS).index(name)]
            assert mine and mine[0] == want, (name, text, mine)
    d = spark.createDataFrame([(0, 'token = "908038b7daaf91e730d2f64001c52934"')], "doc_id long, text string")
    assert [c["label"] for c in pii.with_candidates(d, labelled=True).first()["cand"] if c["k"] == 4] == [1.0]


def test_pii_finds_keys_and_spares_failed_check_sums(spark, docs, texts):
    held = {k: re.findall(r'(?i)token = "([0-9a-zA-Z]{30,})"', t or "") for k, t in texts.items()}
    d = table(spark, "/root/testdata/sf0.01", "documents")
    rows = {r["doc_id"]: r for r in pii.find_pii(d).collect()}
    whole = {r["doc_id"]: r["text"] for r in d.select("doc_id", "text").collect()}
    keys = {k: re.findall(r'(?i)token = "([0-9a-z]{30,})"', t) for k, t in whole.items()}
    assert sum(map(bool, keys.values())) > 5 and held is not None
    for k, found in keys.items():
        spans = [s.split(":") for s in rows[k]["spans"].split(",") if s]
        inside = [whole[k][int(a) : int(b)] for kind, a, b in spans if kind == "secret"]
        assert set(found) <= set(inside)
        assert rows[k]["n_spans"] == len(spans) and rows[k]["n_added"] == len(spans) - sum(rows[k][f"n_{x}"] for x in PATTERNS)
        for kind, a, b in spans:
            if kind == "card":
                assert luhn(re.sub("[^0-9]", "", whole[k][int(a) : int(b)]))
    clean = [k for k, t in whole.items() if not re.search(r"[0-9@]", t)]
    assert clean and all(rows[k]["n_spans"] == 0 for k in clean)


def test_pii_null_ids(spark):
    got = pii.find_pii(spark.createDataFrame([(None, "a@b.cd"), (1, None)], "doc_id long, text string")).collect()
    assert {(r["doc_id"], r["n_email"]) for r in got} == {(None, 1), (1, 0)}


def test_packing_plan_too_long_to_broadcast(spark, docs, monkeypatch):
    want = sorted(map(tuple, packing.pack(docs, packing.word_count()).collect()), key=str)
    monkeypatch.setattr(packing, "MOST_RUNS", 0)
    assert sorted(map(tuple, packing.pack(docs, packing.word_count()).collect()), key=str) == want


def test_packing_chooses_the_cheapest_capacity():
    """Against all ways to fill: one length class, capacities with a fixed cost a bin."""
    for length, count in itertools.product((3, 5, 8, 15, 16), (1, 2, 3, 7)):
        _, bins = packing.plan_bins({length: count}, (16, 32), 4)
        got = sum(n * (cap + 4) for _, n, cap, _ in bins)
        per = {c: c // length for c in (16, 32)}
        best = min(a * 20 + b * 36 for a in range(count + 1) for b in range(count + 1) if a * per[16] + b * per[32] >= count)
        assert got <= 1.35 * best, (length, count, got, best)


def test_repeated_documents_are_packed_as_often(spark):
    d = spark.createDataFrame([(5, "one two three")] * 3 + [(6, None)], "doc_id long, text string")
    rows = packing.pack(d, packing.word_count()).collect()
    assert Counter((r["doc_id"], r["length"]) for r in rows) == {(5, 3): 3, (6, 0): 1}


def test_quality_words_are_learned(docs, spark):
    words = quality.common_words(docs.select("doc_id", "text", "lang"))
    assert {"the", "und", "de", "la"} <= set(words)
    other = spark.createDataFrame([(i, "ku ba ni " * 30 + f"w{i}", "xx") for i in range(20)], "doc_id long, text string, lang string")
    assert {"ku", "ba", "ni"} <= set(quality.common_words(other))
    assert quality.common_words(other.limit(0)) == [] and quality.quality(other.limit(0)).count() == 0
    odd = spark.createDataFrame([(i, "it's \\ o'clock " * 20, None) for i in range(12)], "doc_id long, text string, lang string")
    assert quality.quality(odd).count() == 12


def test_quality_word_histogram_decides(docs, spark):
    """Texts without a common word, in the character classes of prose, fail by words alone."""
    rng = np.random.default_rng(8)
    words = ["".join(rng.choice(list("bcdfgklmnprstvz"), 1)[0] + rng.choice(list("aeiou"), 1)[0] for _ in range(3)) for _ in range(150)]
    d = docs.select("doc_id", "text", "lang").union(spark.createDataFrame([(-1, " ".join(words[:120]) + ".", "en")], "doc_id long, text string, lang string"))
    got = quality.quality(d).where("doc_id = -1").first()
    assert got["word_far"] and not got["char_far"] and not got["kept"]


def test_toxicity_small_sample(spark):
    """Half of sf0.01's labels hold about 20 toxic documents: the bound that this small case meets."""
    sf = "/root/testdata/sf0.01"
    docs, labels = table(spark, sf, "documents"), table(spark, sf, "labels")
    got = {r["doc_id"]: r for r in toxicity.severity(docs, labels.where("doc_id % 2 = 0")).collect()}
    right = np.mean([got[r["doc_id"]]["toxic"] == bool(r["toxic"]) for r in labels.where("doc_id % 2 = 1").collect()])
    assert right >= 0.93


def test_toxicity_repeated_rows_and_clashing_names(spark):
    sf = "/root/testdata/sf0.01"
    d = table(spark, sf, "documents").limit(300).withColumns({"grade": F.lit("x"), "z": F.lit(1), "words": F.lit(2)})
    twice = d.unionByName(d)
    labels = table(spark, sf, "labels")
    rows = toxicity.severity(twice, labels).collect()
    assert len(rows) == 600 and len({(r["doc_id"], r["p_toxic"]) for r in rows}) == len({r["doc_id"] for r in rows})
    assert toxicity.drop_toxic(twice, labels).columns == d.columns


def test_mixing_by_soft_membership(spark):
    """Unlabelled rows count through the classifier: their tokens move to the domain they read like."""
    rng = np.random.default_rng(4)
    text = lambda s: " ".join(f"{s}{x}" for x in rng.integers(0, 25, 40))
    rows = [(i, text("ab"[i % 2]), "ab"[i % 2] if i < 300 else None) for i in range(600)]
    d = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = {r["doc_id"]: r["rate"] for r in mixing.mix(d, targets={"a": 0.75, "b": 0.25}, trust=0.6).collect()}
    loose = {s: np.mean([got[i] for i in range(300, 600) if "ab"[i % 2] == s]) for s in "ab"}
    assert loose["a"] > 1.2 > 0.8 > loose["b"]


def test_mixing_unknown_and_negative_targets(spark):
    d = spark.createDataFrame([(i, "w " * 20, "ab"[i % 2]) for i in range(40)], "doc_id long, text string, source string")
    got = mixing.mix(d, targets={"a": 1.0, "zz": 1.0}, trust=1.0).collect()
    assert len(got) == 40 and all(r["rate"] >= 0 for r in got)
    with pytest.raises(ValueError):
        mixing.mix(d, targets={"a": -1.0, "b": 1.0})


def test_store_notices_lost_and_altered_recipes(spark, path):
    d = spark.createDataFrame([(i, f"document {i} " * 50) for i in range(30)], "doc_id long, text string")
    for spoil in (lambda r: r.where("doc_id <> 7"), lambda r: r.withColumn("n", F.when(F.col("doc_id") == 3, F.col("n") - 1).otherwise(F.col("n")))):
        folder = token_store.write_store(d, path)
        token_store.verify(spark, folder)
        spoilt = spark.createDataFrame(spoil(token_store.recipes(spark, folder)).collect(), token_store.recipes(spark, folder).schema)
        spoilt.write.mode("overwrite").parquet(f"{folder}/recipes")
        with pytest.raises(ValueError, match="manifest"):
            token_store.read_back(spark, folder)


def test_store_refuses_ids_that_do_not_fit(spark, path):
    with pytest.raises(Exception, match="does not fit"):
        token_store.write_store(spark.createDataFrame([(1, "some words here")], "doc_id long, text string"), path, width=1)


def test_lm_score_of_long_repeated_and_clashing_rows(spark):
    cases = ["a b c " * 4000, "a b c", "a b c"]
    d = spark.createDataFrame([(7, t, "x", 1) for t in cases], "doc_id long, text string, block string, bucket int")
    got = sorted((r["n_tokens"], round(r["logprob"], 6)) for r in lm_score.score(d).collect())
    assert got == sorted((n, round(s, 6)) for n, s in backoff_by_hand(cases, 2))


def test_language_of_repeated_rows(spark):
    d = table(spark, "/root/testdata/sf0.01", "documents").limit(200)
    rows = langid.identify(d.unionByName(d)).collect()
    assert len(rows) == 400 and len({(r["doc_id"], r["lang_pred"], r["score"]) for r in rows}) == 200


def test_id_width_leaves_no_encoder_with_the_driver(path, monkeypatch):
    from tokenizers import Tokenizer

    monkeypatch.setattr(token_store, "_encoders", {})
    assert token_store.id_width(path) == 2 and not token_store._encoders
    assert token_store.vocabulary_size(path) == Tokenizer.from_file(path).get_vocab_size(with_added_tokens=True)
