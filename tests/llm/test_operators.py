"""Each training-data operator against brute force on small texts, edge cases among them."""

import hashlib
import math
import random
import re
import zlib
from collections import Counter
from fractions import Fraction

import numpy as np
import pytest

from hyperladder.llm import exact_dedup, mixing, near_dedup, pii, ppm, quality, repeats, sentencepieces, sharding, winnowing

WORDS = ["alpha", "beta", "gamma", "delta", "épsilon", "zeta", "Eta", "theta,", "iota.", "kappa", "lambda", "mu"]
CLASH = "kept boolean, range int, text string, doc_id long, label double, source string, h long"


def texts(n=60, seed=1, least=0, most=60):
    rng = random.Random(seed)
    out = [" ".join(rng.choice(WORDS) + (str(rng.randrange(40)) if rng.random() < 0.5 else "") for _ in range(rng.randrange(least, most))) for _ in range(n)]
    return [*out, "", None, "x", " \n\t ", out[3], out[3], out[5]]


def frame(spark, values, first=0):
    """Ids count from ``first``; other columns have names that operators use themselves."""
    rows = [(False, 7, t, i, 0.5, f"s{i % 3}" if i % 5 else None, 9) for i, t in enumerate(values, first)]
    return spark.createDataFrame(rows, CLASH).repartition(3)


def empty(spark):
    return spark.createDataFrame([], CLASH)


OPERATORS = {
    "ppm": lambda d: ppm.score(d, order=3), "exact": exact_dedup.dedup, "unique": exact_dedup.keep_unique, "winnow": lambda d: winnowing.with_edits(d, 5, 4), "shard": sharding.shard, "near": lambda d: near_dedup.near_duplicates(d, 3, 85),
    "pii": pii.spans, "sanitise": pii.sanitise, "repeats": lambda d: repeats.cut_repeats(d), "pieces": sentencepieces.encode, "mix": mixing.mix, "mixed": mixing.mixed, "prints": winnowing.fingerprint,
}


@pytest.mark.parametrize("name", sorted(OPERATORS))
def test_empty_tables(spark, name):
    assert OPERATORS[name](empty(spark)).count() == 0


@pytest.mark.parametrize("name", sorted(OPERATORS))
def test_nulls_and_repeated_rows(spark, name):
    rows = [(None, None, None, None, None, None, None)] * 2 + [(True, 1, "same text here for all of it", 4, 1.0, "a", 2)] * 3 + [(None, None, "", 5, None, None, None)]
    out = OPERATORS[name](spark.createDataFrame(rows, CLASH)).collect()
    if name == "unique":
        assert sorted((r["doc_id"] or -1, r["text"] or "") for r in out) == [(4, "same text here for all of it"), (5, "")]
    else:
        assert len(out) == 6


def test_ppm(spark):
    values = texts(most=20)
    df = frame(spark, values)
    got = {r["doc_id"]: r for r in ppm.score(df, order=4, block_bytes=3000).collect()}
    model, counts, tokens = ppm.AdaptiveModel(4), Counter(), {}
    for i, t in enumerate(values):
        raw = (t or "").encode()
        tokens[i] = [*raw.lower().split(), None]
        if zlib.crc32(str(i).encode()) % 7 != 2:
            model.learn(raw)
            counts.update(tokens[i])
    n, v = sum(counts.values()), len(counts)
    for i, t in enumerate(values):
        r = got[i]
        assert r["held_out"] == (zlib.crc32(str(i).encode()) % 7 == 2)
        assert r["score"] == pytest.approx(model.score((t or "").encode()), abs=1e-9)
        assert r["base_score"] == pytest.approx(sum(math.log10((counts[w] + 1) / (n + v + 1)) for w in tokens[i]), abs=1e-6)
        assert (r["n_tokens"], r["n_known"], r["train_tokens"]) == (len(tokens[i]), sum(counts[w] > 0 for w in tokens[i]), n)
    history = b"alph"
    assert sum(10 ** model.log10(history, s) for s in [b for b in range(0xF5) if b not in (0xC0, 0xC1)] + [ppm.END]) == pytest.approx(1)


def test_adaptive_ppm(spark):
    got = {r["doc_id"]: r["score"] for r in ppm.adaptive_score(frame(spark, ["abababababababab", "qzkwjvxyfhpbnmlt", ""])).collect()}
    assert got[0] > got[1] and got[2] == pytest.approx(-math.log10(ppm.ALPHABET))


def test_exact_dedup(spark):
    values = texts()
    got = {r["doc_id"]: r for r in exact_dedup.dedup(frame(spark, values)).collect()}
    same = {}
    for i, t in enumerate(values):
        same.setdefault(t or "", []).append(i)
    for i, t in enumerate(values):
        r, group = got[i], same[t or ""]
        assert (r["keep_id"], r["group_size"], r["kept"], r["text_sha256"]) == (max(group), len(group), i == max(group), hashlib.sha256((t or "").encode()).hexdigest())
    assert exact_dedup.keep_unique(frame(spark, values)).count() == len(same)


def test_digest_index_over_batches(spark):
    index = exact_dedup.DigestIndex(spark, buckets=4)
    one = exact_dedup.dedup(frame(spark, ["a", "b", "b"]), index)
    two = exact_dedup.dedup(frame(spark, ["b", "c"], first=10), index)
    assert {r["doc_id"]: r["kept"] for r in one.collect()} == {0: True, 1: False, 2: True}
    assert {r["doc_id"]: (r["kept"], r["keep_id"]) for r in two.collect()} == {10: (False, 2), 11: (True, 11)}
    assert index.rows().count() == 3
    index.add(exact_dedup.digests_of(frame(spark, ["b", "c"], first=10)), "again")
    assert index.rows().count() == 3


def _chosen(points, k, w):
    if not len(points):
        return []
    size = min(k, len(points))
    h = [int(winnowing._gram_hashes(points[i : i + size], size)[0]) >> 32 for i in range(len(points) - size + 1)]
    out = []
    for a in range(max(1, len(h) - w + 1)):
        win = h[a : a + w]
        j = a + max(x for x in range(len(win)) if win[x] == min(win))
        if not out or out[-1] != (h[j], j):
            out.append((h[j], j))
    return out


@pytest.mark.parametrize(("k", "w"), [(12, 20), (3, 4), (5, 1), (1, 3)])
def test_winnowing(k, w):
    rng = random.Random(2)
    points = [np.array([rng.randrange(3) for _ in range(rng.randrange(70))], np.uint32) for _ in range(80)]
    for p, (h, at) in zip(points, winnowing.fingerprints(points, k, w), strict=True):
        assert [tuple(map(int, x)) for x in zip(h, at, strict=True)] == _chosen(p, k, w)


def test_winnowing_guarantee_and_edits(spark):
    values = texts(least=3)
    got = {r["doc_id"]: r for r in winnowing.with_edits(frame(spark, values)).collect()}
    whole = [t or "" for t in values]
    for i, t in enumerate(whole):
        after = whole[(i + 1) % len(whole)]
        cut = len(t) // 4
        edited = t[: len(t) - cut] + after[:cut]
        assert got[i]["n_chars"] == len(t) and got[i]["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        assert 0 <= got[i]["near_next"] <= 1
    shared = "this run of characters is long enough to be found"
    a, b = (winnowing.fingerprints([np.frombuffer(x.encode("utf-32-le"), np.uint32)])[0][0] for x in ("before it " + shared + " tail one", "quite another head " + shared + "!"))
    assert set(a.tolist()) & set(b.tolist())


def test_sharding(spark):
    values = texts(400)
    got = sharding.shard(frame(spark, values)).collect()
    assert sorted(r["doc_id"] for r in got) == list(range(len(values)))
    sizes, slots, group = Counter(), {}, {}
    for r in got:
        raw = (values[r["doc_id"]] or "").encode()
        assert r["size"] == len(raw) + 1 and r["text_crc32"] == zlib.crc32(raw) and r["law"] == "bytes" and r["grown_shard"] is None
        sizes[r["shard"]] += r["size"]
        slots.setdefault(r["shard"], []).append(r["slot"])
        group.setdefault(raw, set()).add(r["shard"])
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert set(sizes) == set(range(8)) and max(sizes.values()) - min(sizes.values()) <= 0.04 * sum(sizes.values()) / 8 + 1200


def test_sharding_of_one_hot_text(spark):
    got = sharding.shard(frame(spark, ["hot"] * 900 + texts(300))).collect()
    sizes = Counter()
    for r in got:
        sizes[r["shard"]] += r["size"]
    assert len(sizes) == 8 and max(sizes.values()) < 1.1 * sum(sizes.values()) / 8 + 1200


def test_quality_rules(spark, sf):
    rng = np.random.default_rng(0)
    x = rng.random((600, 3))
    y = ((x[:, 0] > 0.6) & (x[:, 1] <= 0.5)).astype(int)
    model = quality.fit_arrays(x, y, ["a", "b", "c"])
    p = model.predict({n: x[:, i] for i, n in enumerate("abc")})
    assert ((p > 0.5) == y).mean() > 0.97 and len(model.rules) < 60
    df = spark.createDataFrame([tuple(map(float, r)) for r in x[:50]], "a double, b double, c double").coalesce(1)
    assert np.allclose([r[0] for r in df.select(model.column()).collect()], p[:50])
    assert quality.fit_arrays(x, np.ones(600), ["a", "b", "c"]).rules == []
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    out = quality.score(docs, labels).toPandas().merge(labels.toPandas(), on="doc_id")
    assert (out[out.held_out].predicted == out[out.held_out].quality).mean() > 0.85
    kept = {r["doc_id"] for r in quality.keep_good(docs, labels).collect()}
    assert kept == set(quality.score(docs, labels).where("predicted = 1").toPandas().doc_id)
    blank = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert quality.score(frame(spark, ["a", None, ""]), blank).select("score").distinct().count() == 1


def _components(sets, percent):
    label = {i: i for i in sets}

    def root(i):
        while label[i] != i:
            i = label[i]
        return i

    for i in sets:
        for j in sets:
            if i < j and sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= percent * len(sets[i] | sets[j]):
                a, b = root(i), root(j)
                label[max(a, b)] = min(a, b)
    return {i: root(i) for i in sets}


def test_near_dedup(spark):
    rng = random.Random(3)
    base = [" ".join(rng.choice(WORDS) + str(rng.randrange(90)) for _ in range(60)) for _ in range(12)]
    values = list(base)
    for t in base[:6] * 6:
        words = t.split()
        for _ in range(rng.randrange(4)):
            words[rng.randrange(len(words))] = "changed" + str(rng.randrange(99))
        values.append(" ".join(words).upper() if rng.random() < 0.2 else " ".join(words))
    values += ["", None, "one", "one two", "ONE two", "one two three"]
    sets = {}
    for i, t in enumerate(values):
        w = (t or "").encode().lower().split()
        sets[i] = set(zip(w, w[1:], w[2:])) if len(w) > 2 else {tuple(w)} if w else set()
    want = _components(sets, 85)
    got = {r["doc_id"]: r for r in near_dedup.near_duplicates(frame(spark, values), 3, 85).collect()}
    assert {i: r["component_id"] for i, r in got.items()} == want
    assert all(r["n_shingles"] == len(sets[i]) and r["kept"] == (want[i] == i) for i, r in got.items())


def test_dense_region_beyond_the_window(spark):
    """Many texts that share most of their words but not enough, and a few real pairs among them."""
    rng = random.Random(4)
    common = [f"c{i}" for i in range(120)]
    values = [" ".join(common + [f"u{i}_{j}" for j in range(22)]) for i in range(60)]
    values += [values[i] + " tail" for i in (5, 25, 45)]
    sets = {i: set(zip(t.split(), t.split()[1:], t.split()[2:])) for i, t in enumerate(values)}
    got = {r["doc_id"]: r["component_id"] for r in near_dedup.near_duplicates(frame(spark, values), 3, 85, trees=8, neighbours=1).collect()}
    assert got == _components(sets, 85) and rng


def test_star_of_variants_in_a_crowded_region(spark):
    """Hundreds of variants that are linked with one text in their middle, and hardly any two with each other."""
    rng = random.Random(6)
    centre = [f"w{i}" for i in range(200)]
    values = []
    for i in range(400):
        words = list(centre)
        for k in range(5):  # five words apart from each other, fifteen shingles: a likeness of 183 / 213
            at = 40 * k + rng.randrange(3, 37)
            words[at] = f"v{i}_{at}"
        values.append(" ".join(words))
    values[200:200] = [" ".join(centre)]
    got = {r["doc_id"]: r["component_id"] for r in near_dedup.near_duplicates(frame(spark, values), 3, 85).collect()}
    assert got == dict.fromkeys(range(401), 0)


EMAIL, IP, CARD, PHONE = r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", r"[0-9]([\x20-]?[0-9])+", r"\+[0-9][\x20().0-9-]+[0-9]"


def _luhn(digits):
    return sum((int(c) * 2 - 9 * (int(c) > 4)) if i % 2 else int(c) for i, c in enumerate(reversed(digits))) % 10 == 0


def _base(t):
    digits = lambda m: re.sub("[^0-9]", "", m.group())
    out = [("email", *m.span()) for m in re.finditer(EMAIL, t)]
    out += [("ip", *m.span()) for m in re.finditer(IP, t) if all(int(x) <= 255 for x in m.group().split("."))]
    out += [("card", *m.span()) for m in re.finditer(CARD, t) if 13 <= len(digits(m)) <= 19 and _luhn(digits(m))]
    return out + [("phone", *m.span()) for m in re.finditer(PHONE, t) if 9 <= len(digits(m)) <= 15]


def test_pii_base_spans(spark):
    rng = random.Random(2)
    parts = [*"ab@.-+ 0123456789()_é\n1.2", "a@b.c", "4111111111111111", "1.2.3.4", "+1 555 123 4567", "4111 1111 1111 1111", " 255.", "@x.y", "😀"]
    values = ["".join(rng.choice(parts) for _ in range(rng.randrange(40))) for _ in range(1500)] + ["9" * 50_000, "a" * 50_000, "a.b" * 9000 + "@c.d", "a@" + "b." * 9000 + "c", "+1" + "." * 50_000, None, ""]
    got = {r["doc_id"]: r for r in pii.spans(frame(spark, values)).collect()}
    for i, t in enumerate(values):
        base = _base(t or "")
        text = ",".join(f"{k}:{a}:{b}" for k, a, b in base)
        assert got[i]["base_sha256"] == hashlib.sha256(text.encode()).hexdigest() and got[i]["spans"].startswith(text)
        assert [got[i][f"n_{k}"] for k in pii.KINDS] == [sum(x[0] == k for x in base) for k in pii.KINDS]


def test_pii_disclosing_terms(spark):
    names = ["alpha", "beta", "gamma", "delta", "eps", "zeta"]
    values = [f"{w} about Zorgo mail boss@corp.com then {w}{i} again." for i, w in enumerate(names)] + [f"other text number{i} then again" for i in range(200)]
    rows = {r["doc_id"]: r for r in pii.spans(frame(spark, values)).collect()}
    for i in range(6):
        a = values[i].index("Zorgo")
        assert f",term:{a}:{a + 5}" in rows[i]["spans"] and rows[i]["n_terms"] == 3  # about, Zorgo, mail
    assert all(rows[i]["spans"] == "" for i in range(6, 206))
    clean = {r["doc_id"]: r["text"] for r in pii.sanitise(frame(spark, values)).collect()}
    assert clean[0] == "alpha    [EMAIL] then alpha0 again." and clean[10] == values[10]


def test_pii_terms_far_from_mentions(spark):
    names = ["alpha", "beta", "gamma", "delta", "eps", "zeta"]
    far = " ".join(f"é{i}" for i in range(60))
    values = [f"{w} about Zorgo mail boss@corp.com then {w}{i} {far}\n\t(Zorgo)  again." for i, w in enumerate(names)] + [f"zorgo 😀 alone{i} zorgo" for i in range(3)]
    values += [f"other text number{i} about mail then again {far}" for i in range(200)]
    rows = {r["doc_id"]: r["spans"] for r in pii.spans(frame(spark, values)).collect()}
    for i, t in enumerate(values):
        want = [f"term:{m.start()}:{m.end()}" for m in re.finditer(r"\S+", t) if m.group().strip("()").lower() == "zorgo"]
        assert [x for x in rows[i].split(",") if x.startswith("term")] == want, i
    clean = {r["doc_id"]: r["text"] for r in pii.sanitise(frame(spark, values)).collect()}
    assert clean[6] == "[TERM] 😀 alone0 [TERM]" and not any("zorgo" in t.lower() for t in clean.values())


def test_repeats(spark):
    rng = random.Random(5)
    passage = "".join(rng.choice("abcdefgh ") for _ in range(90))
    values = ["".join(rng.choice("abc ") for _ in range(rng.randrange(200))) for _ in range(40)]
    for i in range(0, 40, 4):
        at = rng.randrange(len(values[i]) + 1)
        values[i] = values[i][:at] + passage[rng.randrange(30) :] + values[i][at:]
    values += ["ab" * 200, "ab" * 120, values[0], values[0], None, "", passage[:50], passage[:49], "é" * 60]
    first, raw = {}, [(t or "").encode() for t in values]
    for i, t in enumerate(raw):
        for p in range(len(t) - 49):
            first.setdefault(t[p : p + 50], i)
    got = {r["doc_id"]: r for r in repeats.cut_repeats(frame(spark, values), with_text=True).collect()}
    for i, t in enumerate(raw):
        gone = [False] * len(t)
        for p in range(len(t) - 49):
            if first[t[p : p + 50]] < i:
                gone[p : p + 50] = [True] * 50
        kept = bytes(b for b, g in zip(t, gone, strict=True) if not g)
        spans = sum(g and (j == 0 or not gone[j - 1]) for j, g in enumerate(gone))
        r = got[i]
        assert (r["n_bytes"], r["n_removed"], r["n_spans"], bytes(r["kept_text"])) == (len(t), sum(gone), spans, kept)
        assert r["kept_sha256"] == hashlib.sha256(kept).hexdigest()


def test_pieces(spark):
    values = [*texts(20), "▁x  y", "日本 語 😀", "a" * 3000]
    rows = {r["doc_id"]: r for r in sentencepieces.encode(frame(spark, values), n=3, block_chars=500).collect()}
    vocab = sentencepieces.Vocabulary.read()
    for i, t in enumerate(values):
        r = rows[i]
        assert r["round_trip"] and vocab.decode(r["ids"]) == (t or "") and r["n_pieces"] == len(r["ids"]) == r["nbest_pieces"][0]
        word = sentencepieces.marked(t or "")
        if 0 < len(word) < 400:
            assert np.allclose(r["nbest_scores"], [s for s, _ in sentencepieces.astar(word, vocab, 3)])
    texts_ = {r["doc_id"]: r["text"] for r in sentencepieces.decode(sentencepieces.encode(frame(spark, values))).collect()}
    assert texts_ == {i: t or "" for i, t in enumerate(values)}


def test_every_segmentation_decodes_to_its_text(spark):
    values = [*texts(20), "▁x  y", "日本 語 😀", "aaaaaaa aaaa", "a" * 300]
    vocab = sentencepieces.Vocabulary.read()
    for r in sentencepieces.encode(frame(spark, values), n=5).collect():
        all_ids = [tuple(sentencepieces.edited(r["ids"], e)) for e in r["nbest_edits"]]
        assert all_ids[0] == tuple(r["ids"]) and len(set(all_ids)) == len(all_ids) == len(r["nbest_scores"]) and r["round_trip"]
        assert [len(ids) for ids in all_ids] == r["nbest_pieces"] and all(vocab.decode(ids) == (values[r["doc_id"]] or "") for ids in all_ids)


def test_nbest_against_all_segmentations():
    vocab = sentencepieces.Vocabulary.of(["▁", "a", "b", "ab", "ba", "▁a", "aab", "▁▁"], [-3.0, -2, -2.5, -3.1, -3, -4, -5, -4.0], [True] * 8, {i: 100 + i for i in range(256)})
    rng = random.Random(3)

    def all_scores(points):
        s, out = "".join(chr(c) for c in points), []

        def go(i, score):
            if i == len(s):
                out.append(score)
                return
            if s[i] not in vocab.lookup:
                go(i + 1, score + vocab.unknown_score)
            for n in range(1, min(4, len(s) - i) + 1):
                if s[i : i + n] in vocab.lookup:
                    go(i + n, score + vocab.scores[vocab.lookup[s[i : i + n]]])

        go(0, 0.0)
        return sorted(out, reverse=True)

    for _ in range(100):
        values = ["".join(rng.choice("ab c") for _ in range(rng.randrange(9))) for _ in range(5)]
        for (_, scores, _), t in zip(sentencepieces.encode_block(values, vocab, 5), values, strict=True):
            assert np.allclose(all_scores(sentencepieces.marked(t))[:5], scores)


@pytest.mark.parametrize("weights", [{"a": 1, "b": 1, "c": 1}, {"a": 5, "b": 2, "c": 1}, {"a": 1000, "b": 1, "c": 1}])
def test_schedule_deviates_by_less_than_a_block(weights):
    parts = mixing.whole_parts(weights, 120)
    schedule, seen = mixing.period_schedule(parts), Counter()
    assert sum(parts.values()) == len(schedule)
    for slot, s in enumerate(schedule, 1):
        seen[s] += 1
        assert all(abs(seen[x] - slot * parts[x] / len(schedule)) < 1 for x in parts)


@pytest.mark.parametrize("weights", [{"a": 5, "b": 2, "c": 1}, {"a": 0.3, "b": 0.7**0.7, "c": 1e-3}, {i: 1 + i % 7 for i in range(3000)}])
def test_deviation_from_the_given_weights_over_many_periods(weights):
    blocks = {s: int(w * 9000 / sum(weights.values())) + 3 for s, w in weights.items()}
    total, (p, *_) = sum(map(Fraction, weights.values())), mixing.phases(blocks, weights, 120)
    assert p["length"] > 2000 and sum(p["done"].values()) == p["length"]
    for s, places in p["places"].items():
        for j in range(p["done"][s]):
            slot = places[j % len(places)][0] + j // len(places) * p["period"]
            share = Fraction(weights[s]) / total
            assert j - 1 < slot * share < j + 1 and j < (slot + 1) * share + 1
    assert mixing.whole_parts({"a": 5, "b": 2, "c": 1}, 2520) == {"a": 1575, "b": 630, "c": 315}


def test_mixing_of_many_sources(spark):
    df = spark.createDataFrame([(i, f"s{i % 700}") for i in range(3500)], "doc_id long, source string")
    rows = sorted(mixing.mix(df, {f"s{i}": 1 + i % 5 for i in range(700)}, block_rows=2).collect(), key=lambda r: r["position"])
    assert [r["position"] for r in rows] == list(range(3500)) and all(r["release"] <= r["slot"] < r["deadline"] for r in rows)


def test_mixing(spark):
    df = spark.createDataFrame([(i, f"t{i}", "big" if i % 3 else "small" if i % 2 else None) for i in range(500)], "doc_id long, text string, source string")
    rows = sorted(mixing.mix(df, {"big": 3, "small": 2, None: 1}, block_rows=4).collect(), key=lambda r: r["position"])
    assert [r["position"] for r in rows] == list(range(500)) and sorted(r["doc_id"] for r in rows) == list(range(500))
    assert all(r["release"] <= r["slot"] < r["deadline"] for r in rows)
    seen, first = Counter(), [r for r in rows if r["phase"] == 0]
    for n, r in enumerate(first, 1):
        seen[r["source"]] += 1
        for s, share in (("big", 3 / 6), ("small", 2 / 6), (None, 1 / 6)):
            assert abs(seen[s] - n * share) < 2 * 4
    assert [r["doc_id"] for r in mixing.mixed(df, {"big": 3, "small": 2, None: 1}, block_rows=4).collect()] == [r["doc_id"] for r in rows]
