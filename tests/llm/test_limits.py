"""Cases at the edges of the operators' promises, against independent brute force."""

import hashlib
import random
import zlib
from collections import Counter
from fractions import Fraction

import numpy as np
import pytest
from pyspark.sql import functions as F

from hyperladder.llm import exact_dedup, mixing, near_dedup, sharding, winnowing

WORDS = [f"word{i}" for i in range(200)]


def prose(rng, n):
    return " ".join(rng.choice(WORDS) for _ in range(n))


# ------------------------------------------------------------------------------------------------------ fingerprints
M = 2**64


def _hash(points):
    """Polynomial of a run of code points, then two rounds of bit spreading: the documented hash, one number at a time."""
    h = 0
    for p in points:
        h = (h * 0x9E3779B97F4A7C15 + p + 1) % M
    h ^= h >> 31
    h = h * 0xBF58476D1CE4E5B9 % M
    h ^= h >> 29
    return h >> 32


def _print(text, k=12, w=20):
    points = [ord(c) for c in text]
    if not points:
        return []
    size = min(k, len(points))
    h = [_hash(points[i : i + size]) for i in range(len(points) - size + 1)]
    out = []
    for a in range(max(1, len(h) - w + 1)):
        j = max(i for i in range(a, min(a + w, len(h))) if h[i] == min(h[a : a + w]))
        if not out or out[-1][1] != j:
            out.append((h[j], j))
    return [x for x, _ in out]


def _near(a, b):
    a, b = set(a), set(b)
    return len(a & b) / len(a | b) if a and b else float(len(a) == len(b))


@pytest.mark.parametrize("nulls", [0, 20])
def test_fingerprints_and_likeness_of_every_row(spark, nulls):
    rng = random.Random(nulls)
    rows = [(2**60 + 3 * i, prose(rng, rng.randrange(1, 40)) + rng.choice(["", " ü", "😀"])) for i in range(60)] + [(2**60 + 500, ""), (2**60 + 501, None)]
    rows += [(None, prose(rng, 12)) for _ in range(nulls)]
    got = winnowing.with_edits(spark.createDataFrame(rows, "doc_id long, text string").repartition(5)).collect()
    order = sorted(((i is not None, i or 0, t or "") for i, t in rows))
    want = Counter()
    for (known, i, t), (_, _, after) in zip(order, order[1:] + order[:1], strict=True):
        cut = len(t) // 4
        edited = t[: len(t) - cut] + after[:cut]
        own, changed = _print(t), _print(edited)
        text = lambda p: "".join(f"{x:08x}" for x in p)
        want[(i if known else None, len(t), hashlib.sha256(edited.encode()).hexdigest(), text(own), text(changed), round(_near(own, changed), 12), round(_near(own, _print(after)), 12))] += 1
    assert Counter((r[0], r[1], r[2], r[3], r[4], round(r[5], 12), round(r[6], 12)) for r in got) == want


# ------------------------------------------------------------------------------------------------------------ digests
def _verdicts(rows):
    return {r["doc_id"]: (r["keep_id"], r["group_size"], r["kept"], r["text_sha256"]) for r in rows}


def test_batches_of_one_table_give_the_verdicts_of_one_batch(spark):
    rng = random.Random(1)
    rows = [(i, rng.choice(["hot"] * 30 + [f"t{j}" for j in range(60)])) for i in range(900)] + [(-5, None), (-4, "")]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    whole = _verdicts(exact_dedup.dedup(df).collect())
    for batches in (1, 2, 5):
        assert _verdicts(exact_dedup.dedup_in_batches(df, batches).collect()) == whole
    nulls = spark.createDataFrame([(None, "a"), (3, "a"), (None, "b")], "doc_id long, text string")
    got = sorted(((r["doc_id"] or 0, r["keep_id"], r["group_size"], r["kept"]) for r in exact_dedup.dedup_in_batches(nulls).collect()), key=str)
    assert got == [(0, 3, 2, False), (0, None, 1, True), (3, 3, 2, True)]
    assert exact_dedup.dedup_in_batches(df.limit(0)).count() == 0


def test_index_is_opened_by_its_path(spark, tmp_path):
    path = f"file://{tmp_path}/index"
    first = exact_dedup.DigestIndex(spark, path, buckets=4)
    exact_dedup.dedup(spark.createDataFrame([(i, f"t{i}") for i in range(50)], "doc_id long, text string"), first).collect()
    spark.sql(f"DROP TABLE {first.table}")  # what a new session starts with: the folder alone
    again = exact_dedup.DigestIndex(spark, path)
    assert again.buckets == 4 and again.rows().count() == 50
    # a third of the next batch is one text that the index knows
    batch = spark.createDataFrame([(100 + i, "t7" if i % 3 == 0 else f"n{i}") for i in range(300)], "doc_id long, text string")
    out = {r["doc_id"]: r for r in exact_dedup.dedup(batch, again).collect()}
    assert all((r["kept"], r["keep_id"], r["group_size"]) == ((False, 7, 100) if (i - 100) % 3 == 0 else (True, i, 1)) for i, r in out.items()) and len(out) == 300
    plan = exact_dedup.dedup(batch.withColumn("doc_id", F.col("doc_id") + 1000), again)._jdf.queryExecution().toString()
    assert "BroadcastHashJoin" in plan or "broadcast" in plan
    wide = again.rebucketed(f"file://{tmp_path}/wide", 8)
    assert wide.rows().count() == again.rows().count() and exact_dedup.DigestIndex(spark, f"file://{tmp_path}/wide").buckets == 8
    with pytest.raises(ValueError):
        exact_dedup.DigestIndex(spark, path, buckets=16)


# ----------------------------------------------------------------------------------------------------------- sharding
def _placed(rows, shards):
    """Shard of each (hash, id, size) by exact byte quantiles of the middles in order, equal texts of small groups together."""
    rows = sorted(rows, key=lambda r: (r[0], r[1]))
    total, groups = sum(r[2] for r in rows), Counter()
    for h, _, size in rows:
        groups[h] += size
    out, upto, seen = {}, 0, set()
    for h, i, size in rows:
        if h not in seen:
            seen.add(h)
            start = upto
        upto += size
        whole = groups[h] * shards <= sharding.WHOLE_GROUP * total
        middle = 2 * start + groups[h] if whole else 2 * upto - size
        out[i] = min(middle * shards // (2 * total), shards - 1)
    return out


def test_placement_is_the_exact_byte_quantile(spark, monkeypatch):
    rng = random.Random(8)
    values = [prose(rng, rng.randrange(1, 30)) for _ in range(700)] + ["hot text"] * 400 + ["long " * 3000]
    df = spark.createDataFrame(list(enumerate(values)), "doc_id long, text string").repartition(4)
    hashes = {r["doc_id"]: r["h"] for r in df.select("doc_id", F.xxhash64(F.col("text").cast("binary")).alias("h")).collect()}
    want = _placed([(hashes[i], i, len(t.encode()) + 1) for i, t in enumerate(values)], 8)
    for first in (sharding.FIRST_RANGES, 4):  # few ranges at first: the overfull ones are subdivided until all fit
        monkeypatch.setattr(sharding, "FIRST_RANGES", first)
        got = {r["doc_id"]: r["shard"] for r in sharding.shard(df).collect()}
        hot = {i for i, t in enumerate(values) if t == "hot text"}
        assert {i: s for i, s in got.items() if i not in hot} == {i: s for i, s in want.items() if i not in hot}
        assert Counter(got[i] for i in hot) == Counter(want[i] for i in hot)


def test_overfull_ranges_are_subdivided_without_a_cap(spark, monkeypatch):
    monkeypatch.setattr(sharding, "FIRST_RANGES", 2)
    monkeypatch.setattr(sharding, "KEYS_PER_RANGE", 2)
    records = spark.range(20_000).select(F.xxhash64("id").alias("h"), F.col("id").alias("doc_id"), F.lit(1).cast("long").alias("size"), F.lit(1.0).alias("weight"))
    _, held = sharding.fine_ranges(records, least=2)
    assert held["rows"].max() <= 20_000 and held["rows"].sum() == 20_000
    heavy = records.withColumn("weight", F.when(F.col("doc_id") == 5, 1e6).otherwise(1.0))
    _, held = sharding.fine_ranges(heavy, least=2)  # one record above all limits: ends without a further boundary
    assert held["rows"].sum() == 20_000


# ------------------------------------------------------------------------------------------------------------- mixing
@pytest.mark.parametrize("weights", [{"a": 1, "b": 3}, {"a": 1, "b": 9999}, {"a": 2**0.5, "b": 3.14159, "c": 0.1}])
def test_deviation_from_the_target_over_a_hundred_thousand_blocks(weights):
    total = sum(map(Fraction, weights.values()))
    blocks = {s: int(Fraction(w) / total * 100_000) + 2 for s, w in weights.items()}
    (first, *_) = mixing.phases(blocks, weights)
    assert first["length"] > 50_000
    for s, places in first["places"].items():
        share, n = Fraction(weights[s]) / total, len(places)
        for j in range(first["done"][s]):
            slot = places[j % n][0] + j // n * first["period"]
            assert j - 1 < slot * share and (slot + 1) * share < j + 2


def test_mixed_keeps_columns_of_any_name(spark):
    names = ["_id", "_source", "_occurrence", "_position", "_n", "_place", "_h", "_slice", "_rank", "_s", "_sl", "_off", "block", "slot", "phase", "position"]
    rows = [(i % 40, f"s{i % 3}", f"text {i}", *(f"keep{i}{n}" for n in names)) for i in range(120)] + [(None, None, None, *(f"null{n}" for n in names))] * 2
    df = spark.createDataFrame(rows, "doc_id long, source string, text string, " + ", ".join(f"{n} string" for n in names)).repartition(3)
    assert Counter(map(tuple, mixing.mixed(df).collect())) == Counter(map(tuple, rows))
    again = mixing.mixed(df.repartition(5)).collect()
    assert Counter(map(tuple, again)) == Counter(map(tuple, rows))


def test_blocks_grow_with_the_table():
    assert mixing.rows_of_block(10) == 16 and mixing.rows_of_block(16_000_000) == 16 and mixing.rows_of_block(10**11) == 100_000


# -------------------------------------------------------------------------------------------------------- near copies
def test_crowded_region_loses_no_link(spark):
    """Two thousand texts that are 0.70 alike and 300 pairs just above 0.8 among them: more classes share the first values of
    a tree than any window holds."""
    rng = random.Random(12)
    common = [f"c{i}" for i in range(140)]
    values = [" ".join(common + [f"u{i}_{j}" for j in range(60)]) for i in range(2000)]
    for i in rng.sample(range(2000), 300):
        words = values[i].split()
        for j in range(21):
            words[140 + 39 + j] = f"x{i}_{j}"
        values.append(" ".join(words))
    sets = [set(zip(*(t.split()[k:] for k in range(5)))) for t in values]
    assert all(80 * len(sets[-1] | sets[i]) <= 100 * len(sets[-1] & sets[i]) for i in range(2000) if values[-1].split()[160] == values[i].split()[160])
    label = {}
    for i, s in enumerate(values[2000:], 2000):
        label[i] = int(s.split()[140].split("_")[0][1:])
    got = {r["doc_id"]: r["component_id"] for r in near_dedup.near_duplicates(spark.createDataFrame(list(enumerate(values)), "doc_id long, text string").repartition(4), 5, 80).collect()}
    assert got == {i: label.get(i, i) for i in range(len(values))}


def test_components_of_the_whole_small_table(spark, sf):
    docs = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    for size, percent in ((3, 85), (5, 80)):
        sets = {}
        for i, t in docs.items():
            w = (t or "").encode().lower().split()
            sets[i] = set(zip(*(w[k:] for k in range(size)))) if len(w) >= size else {tuple(w)} if w else set()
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
        got = {r["doc_id"]: (r["component_id"], r["n_shingles"]) for r in near_dedup.near_duplicates(spark.read.parquet(f"{sf}/documents.parquet"), size, percent).collect()}
        assert got == {i: (root(i), len(s)) for i, s in sets.items()}


def test_crc_of_texts(spark):
    got = sharding.shard(spark.createDataFrame([(1, "é"), (2, None)], "doc_id long, text string")).collect()
    assert {r["doc_id"]: (r["size"], r["text_crc32"]) for r in got} == {1: (3, zlib.crc32("é".encode())), 2: (1, 0)}


# -------------------------------------------------------------------------------------------------------------- scores
def _ppm(trained, text, order, discount=0.4, symbols=244):
    """log10 probability of one text, from nothing but the definition: counts of all contexts in plain dictionaries."""
    import math

    seen = {}
    for t in trained:
        padded = [-1] * order + [*t, -2]
        for i in range(order, len(padded)):
            for k in range(order + 1):
                here = seen.setdefault(tuple(padded[i - k : i]), Counter())
                here[padded[i]] += 1
    out, padded = 0.0, [-1] * order + [*text, -2]
    for i in range(order, len(padded)):
        gone = set()
        for k in range(order, -1, -1):
            left = {s: n for s, n in seen.get(tuple(padded[i - k : i]), {}).items() if s not in gone}
            if not left:
                continue
            total = sum(left.values())
            if padded[i] in left:
                out += math.log10((left[padded[i]] - discount) / total)
                break
            out += math.log10(discount * len(left) / total)
            gone |= set(left)
        else:
            out -= math.log10(symbols - len(gone))
    return out


@pytest.mark.parametrize("fan", [256, 3])
def test_scores_with_lanes_merged_in_several_levels(spark, fan):
    from hyperladder.llm import ppm

    rng = random.Random(2)
    values = [prose(rng, rng.randrange(12)) for _ in range(40)] + ["", None, "word1 word1 word1", "éé 日本", "word1\n"]
    got = {r["doc_id"]: r["score"] for r in ppm.score(spark.createDataFrame(list(enumerate(values)), "doc_id long, text string").repartition(3), block_bytes=150, lanes=5, fan=fan).collect()}
    raw = [(t or "").encode() for t in values]
    trained = [t for i, t in enumerate(raw) if zlib.crc32(str(i).encode()) % 7 != 2]
    assert got == {i: pytest.approx(_ppm(trained, t, ppm.ORDER), abs=1e-9) for i, t in enumerate(raw)}


# ----------------------------------------------------------------------------------------------------------- sanitising
def test_terms_are_generalised_to_a_shared_beginning(spark):
    from hyperladder.llm import pii

    heads = ["alpha", "beta", "gamma", "delta", "eps", "zeta"]
    values = [f"{w} w{i} Zorgo mail boss@corp.com x{i} y{i}" for i, w in enumerate(heads)]
    values += [f"here zorgo stands alone a{i}" for i in range(3)]  # P(entity | zorgo) is 6 of 9: generalised, not removed
    values += [f"some zorba and zora text b{i}" for i in range(10)]  # zor and shorter are shared by other words
    values += [f"other text number{i}" for i in range(100)]
    rows = spark.createDataFrame(list(enumerate(values)), "doc_id long, text string").repartition(3)
    clean = {r["doc_id"]: r["text"] for r in pii.sanitise(rows).collect()}
    assert clean[6] == "here zor* stands alone a0" and "zor* " in clean[0] and "boss" not in clean[0]
    assert clean[12] == values[12] and clean[30] == values[30]
    got = {r["doc_id"]: (r["n_terms"], r["n_removed"]) for r in pii.spans(rows).collect()}
    assert got[6] == (1, 0) and got[30] == (0, 0)


def test_terms_on_the_given_table_by_brute_force(spark):
    """Term spans of a whole given table against plain counting in dictionaries."""
    import re

    from hyperladder.llm import pii

    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    texts = {r["doc_id"]: r["text"] or "" for r in docs.collect()}
    limits = {"surroundings_": 1, "disclosure": 0.3, "bits": 1.0}  # its entities stand in one document each, so one surrounding must do
    kinds = {r["doc_id"]: r for r in pii.found(docs).collect()}
    term = lambda w: re.sub(r"^[\W_]+|[\W_]+$", "", w.lower())
    mentions = {i: [(k, s["start"], s["end"], s["value"].lower()) for k in pii.KINDS for s in kinds[i][k]] for i in texts}
    word = re.compile(r"[^\x20\x09-\x0D]+")
    near = set()
    for i, t in texts.items():
        for kind, a, b, value in mentions[i]:
            left_at = max(a - pii.NEAR_CHARS, 0)
            left = [m for m in word.finditer(t[left_at:a]) if m.end() < a - left_at and (m.start() > 0 or left_at == 0)][-pii.NEAR_WORDS :]
            right = [m for m in word.finditer(t[b : b + pii.NEAR_CHARS]) if m.start() > 0 and m.end() < pii.NEAR_CHARS][: pii.NEAR_WORDS]
            around = [m.group() for m in left + right]
            near |= {(f"{kind}:{value}", term(w), tuple(around)) for w in around if term(w)}
    has_term, has_entity = {}, {}
    for i, t in texts.items():
        for w in {term(x) for x in word.findall(t)}:
            has_term.setdefault(w, set()).add(i)
        for kind, _, _, value in mentions[i]:
            has_entity.setdefault(f"{kind}:{value}", set()).add(i)
    contexts = Counter((e, w) for e, w, _ in near)
    disclosing = set()
    for (e, w), n in contexts.items():
        given = len(has_term[w] & has_entity[e]) / len(has_term[w])
        if n >= 1 and given >= 0.3 and np.log2(given * len(texts) / len(has_entity[e])) >= 1.0:
            disclosing.add(w)
    got = {r["doc_id"]: [x for x in r["spans"].split(",") if x.startswith("term")] for r in pii.spans(docs, **limits).collect()}
    assert got == {i: [f"term:{m.start()}:{m.end()}" for m in word.finditer(t) if term(m.group()) in disclosing] for i, t in texts.items()}
    assert len(disclosing) > 20


# ------------------------------------------------------------------------------------------------------------- quality
def test_driver_scores_are_those_of_the_model(spark, sf):
    from hyperladder.llm import quality

    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    stats = quality.measured(docs)
    model = quality.fit(stats, labels, where=quality.train_mask())
    rows = stats.toPandas()
    by_hand = {}
    for row in rows.to_dict("records"):
        total = model.intercept
        for rule in model.rules:
            if all((row[name] <= cut) == below for name, below, cut in rule.terms):
                total += rule.weight
        by_hand[row["doc_id"]] = 1 / (1 + np.exp(-total))
    got = {r["doc_id"]: (r["score"], r["predicted"], r["held_out"]) for r in quality.score(docs, labels).collect()}
    for i, (score, predicted, held) in got.items():
        assert score == pytest.approx(by_hand[i]) and predicted == int(score >= 0.7) and held == (zlib.crc32(str(i).encode()) % 4 == 2)


def test_quality_edge_cases(spark, sf):
    from hyperladder.llm import quality

    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    clash = docs.withColumn("s", F.lit("mine")).withColumn("_stats", F.lit(1)).withColumn("score", F.lit(0)).withColumn("bang", F.lit(9))
    kept = quality.keep_good(clash, labels)
    assert kept.columns == clash.columns and kept.count() == quality.keep_good(docs, labels).count()
    odd = spark.createDataFrame([(None, None), (1, ""), (1, ""), (2, "x" * 200_000)], "doc_id long, text string")
    assert quality.score(odd, labels).count() == 4 and quality.score(odd.limit(0), labels).count() == 0
    both = labels.unionByName(labels.withColumn("quality", 1 - F.col("quality")))
    assert quality.score(docs, both).select("score").distinct().count() == 1  # every label is contradicted


# ------------------------------------------------------------------------------------------------------------- repeats
def _maximal_repeats(texts, least):
    """All maximal repeats by brute force: each string of two places or more whose neighbours differ on either side."""
    longest = max(map(len, texts))
    out = {}
    for size in range(least, longest + 1):
        places = {}
        for i, t in enumerate(texts):
            for p in range(len(t) - size + 1):
                places.setdefault(t[p : p + size], []).append((i, p))
        for found in places.values():
            if len(found) < 2:
                continue
            left = {texts[i][p - 1] if p else (i, p) for i, p in found}
            right = {texts[i][p + size] if p + size < len(texts[i]) else (i, p) for i, p in found}
            if len(left) > 1 and len(right) > 1:
                out.setdefault(size, []).append(sorted(found))
    return {(size, tuple(f)) for size, groups in out.items() for f in groups}


def test_all_maximal_repeats_of_any_size(spark):
    from hyperladder.llm import repeats

    rng = random.Random(9)
    make = lambda n, letters="abcdefgh ": "".join(rng.choice(letters) for _ in range(n))
    long, short, line = make(230), make(60), make(33)
    values = [make(40) + long + make(10), short + make(30) + long[:150], make(20) + long[40:] + short, make(9) + short + make(9) + short, line * 3, "ab" * 60, "ab" * 45]
    values += [values[0], values[0], long, "", make(90)]  # exact copies, and a text that is the passage itself
    df = spark.createDataFrame([*enumerate(values), (0, values[0])], "doc_id long, text string").repartition(3)
    got = {}
    for r in repeats.repeat_groups(df, 50, 20).collect():
        got.setdefault((r["grp"], r["size"]), []).append((r["doc_id"], r["start"]))
    want = _maximal_repeats([t.encode() for t in values], 50)
    assert len(got) == len(want) and {(size, tuple(sorted(f))) for (_, size), f in got.items()} == want
    assert max(size for size, _ in want) > 230
    assert repeats.repeat_groups(df.limit(0)).count() == 0


def test_ppm_answers_are_packed_and_carry_the_known_words(spark):
    """Answers are exact and take less than eight bytes each; the vocabulary comes down the merging tree with them."""
    from hyperladder.llm import ppm

    values = np.log10(np.arange(1, 3000) % 7 + 1.5)
    assert len(ppm.packed(values)) < 3 * len(values) and (ppm.unpacked(ppm.packed(values)) == values).all() and not len(ppm.unpacked(ppm.packed(values[:0])))
    rows = spark.createDataFrame([(i, f"word{i % 11} Word{i % 5} again {'x' * i}") for i in range(60)], "doc_id long, text string").repartition(3)
    flat, deep = ({r["doc_id"]: r["base_score"] for r in ppm.score(rows, block_bytes=150, lanes=5, fan=fan).collect()} for fan in (256, 2))
    assert flat == deep and len({"known"} & {c.split()[0] for c in ppm.ANSWERED.split(", ")}) == 1


def test_text_blocks_of_pieces_stay_small(spark):
    """A block of segmentation holds a fifth of a million characters; range functions keep pandas out of workers."""
    import inspect

    from hyperladder.llm import common, sentencepieces

    assert inspect.signature(sentencepieces.encode).parameters["block_chars"].default <= 200_000
    cuts = common.range_of(np.array([3, 3, 9]), np.array([1, 5, 0]))
    rows = spark.createDataFrame([(None, 0), (3, 1), (3, 7), (9, None), (10, 2)], "k long, t long").select(cuts("k", "t").alias("r"))
    assert [r["r"] for r in rows.collect()] == [0, 1, 2, 2, 3] and not hasattr(common, "pd")
    assert common.give_back() is None
