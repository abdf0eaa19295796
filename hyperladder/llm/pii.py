"""Information-theoretic sanitisation of personal data, with DataFrame functions only.

Protected entities are found by pattern: e-mail addresses, IP addresses, card numbers and phone numbers. The corpus then
tells which other terms give an entity away: for a term t that stands near mentions of an entity e, P(e | t) is the share of
the documents with t that also have e, wherever in the text, and log2(P(e | t) / P(e)) the information that t discloses about
e. A term that passes both thresholds, in enough different surroundings (equal passages count once), is removed if it all but
names the entity, else generalised: everywhere, also in documents without a mention. Generalising goes up a ladder that the
corpus itself provides: the longest beginning of the term that enough other words share, so that a word that begins like
this no longer discloses any entity beyond the threshold (``Zorgo`` to ``zor*``); where no beginning is shared enough, ``[TERM]``.

Patterns run without backtracking over long runs: a look-behind lets a match start only where a run starts (or where the last
match ended), which gives the same leftmost matches. Offsets count code points; they follow from the lengths of the pieces
between matches.

Edge cases: null counts as empty, without spans; rows are told apart by id and text, so repeated rows get the same spans;
matches that fail a check are dropped and not tried again; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from hyperladder.llm.common import WORD, settle, text_or_empty

KINDS = ("email", "ip", "card", "phone")
_LOCAL = r"A-Za-z0-9._%+\-"
PATTERNS = {
    "email": rf"(?:\G|(?<![{_LOCAL}]))[{_LOCAL}]++@[A-Za-z0-9\-]++(?:\.[A-Za-z0-9\-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"(?<![0-9])(?<![0-9][\x20\-])[0-9](?:[\x20\-]?[0-9]){12,}+",
    "phone": r"\+[0-9][\x20().0-9\-]+[0-9]",
}
#: Cheap signs that a text may have a kind at all.
SIGNS = {"email": lambda t: t.contains("@"), "ip": lambda t: t.rlike(r"[0-9]\.[0-9]"), "card": lambda t: t.rlike(r"[0-9][\x20\-]?[0-9][\x20\-]?[0-9][\x20\-]?[0-9][\x20\-]?[0-9]"), "phone": lambda t: t.contains("+")}
SPAN = "array<struct<start:int,end:int,value:string>>"

#: Words on either side of a mention that count as its surroundings, and characters to look for them in.
NEAR_WORDS, NEAR_CHARS = 5, 120
#: Different surroundings a term must share with an entity, least P(e | t), least information in bits, and P(e | t) for removal.
SURROUNDINGS, DISCLOSURE, BITS, REMOVAL = 3, 0.5, 3.0, 0.9


def partial_of(f, kind: str):
    """A function of one column; Spark would take a second parameter, even one with a default, for the index."""
    return lambda s: f(kind, s)


def placed(text: Column, pattern: str) -> Column:
    """All matches with their offsets in code points."""
    matches = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    pieces = F.split(text, pattern, -1)
    both = F.zip_with(pieces, matches, lambda p, m: F.struct(F.length(p).alias("gap"), m.alias("value")))
    both = F.filter(both, lambda x: x["value"].isNotNull())
    start = F.struct(F.lit(0).alias("at"), F.array().cast(SPAN).alias("out"))

    def step(acc: Column, x: Column) -> Column:
        begin = acc["at"] + x["gap"]
        end = begin + F.length(x["value"])
        return F.struct(end.alias("at"), F.concat(acc["out"], F.array(F.struct(begin.alias("start"), end.alias("end"), x["value"].alias("value")))).alias("out"))

    return F.aggregate(both, start, step, lambda acc: acc["out"])


def _digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def _luhn(digits: Column) -> Column:
    n = F.length(digits)

    def part(i: Column) -> Column:
        d = F.substring(digits, i, F.lit(1)).cast("int")
        twice = d * 2
        return F.when((n - i) % 2 == 1, twice - F.when(twice > 9, 9).otherwise(0)).otherwise(d)

    return F.aggregate(F.sequence(F.lit(1), n), F.lit(0), lambda a, i: a + part(i)) % 10 == 0


def _byte(part: Column) -> Column:
    short = F.regexp_replace(part, "^0+", "")
    return (F.length(short) <= 3) & (F.concat(F.lit("0"), F.substring(short, 1, 3)).cast("int") <= 255)


CHECKS = {
    "email": lambda v: F.lit(True),
    "ip": lambda v: F.forall(F.split(v, r"\."), _byte),
    "card": lambda v: F.length(_digits(v)).between(13, 19) & _luhn(_digits(v)),
    "phone": lambda v: F.length(_digits(v)).between(9, 15),
}


def spans_by_kind(text: Column) -> dict[str, Column]:
    none = F.array().cast(SPAN)

    def of(kind: str) -> Column:
        return F.when(SIGNS[kind](text), F.filter(placed(text, PATTERNS[kind]), lambda s: CHECKS[kind](s["value"]))).otherwise(none)

    return {k: of(k) for k in KINDS}


def found(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, key (hash of the text), one array of spans per kind, and for texts with any span its mentions with what stands around."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), text_or_empty(text_col).alias("text"))
    rows = rows.select("doc_id", "text", *[c.alias(k) for k, c in spans_by_kind(F.col("text")).items()])

    def mention(kind: str, s: Column) -> Column:
        first = F.greatest(s["start"] - NEAR_CHARS, F.lit(0))
        left = F.substring(F.col("text"), first + 1, s["start"] - first)
        right = F.substring(F.col("text"), s["end"] + 1, F.lit(NEAR_CHARS))
        return F.struct(F.lit(kind).alias("kind"), F.lower(s["value"]).alias("value"), left.alias("left"), right.alias("right"), first.alias("left_at"), s["end"].alias("right_at"))

    mentions = F.concat(*[F.transform(k, partial_of(mention, k)) for k in KINDS])
    return rows.select("doc_id", F.xxhash64("text").alias("key"), *KINDS, mentions.alias("mentions"))


def surroundings(rows: DataFrame) -> DataFrame:
    """One row for each word near a mention: doc_id, key, entity, term, start, end, context (hash of all words around)."""
    m = rows.where(F.size("mentions") > 0).select("doc_id", "key", F.explode("mentions").alias("m"))
    left, right = placed(F.col("m.left"), WORD), placed(F.col("m.right"), WORD)
    shifted = lambda spans, at: F.transform(spans, lambda s: F.struct((s["start"] + at).alias("start"), (s["end"] + at).alias("end"), s["value"].alias("value")))
    # a word cut by the edge of what was looked at, or touching the mention, is no word of its own
    near = F.concat(
        F.reverse(F.slice(F.reverse(F.filter(shifted(left, F.col("m.left_at")), lambda s: (s["end"] < F.col("m.left_at") + F.length("m.left")) & ((s["start"] > F.col("m.left_at")) | (F.col("m.left_at") == 0)))), 1, NEAR_WORDS)),
        F.slice(F.filter(shifted(right, F.col("m.right_at")), lambda s: (s["start"] > F.col("m.right_at")) & ((s["end"] < F.col("m.right_at") + NEAR_CHARS))), 1, NEAR_WORDS),
    )
    m = m.select("doc_id", "key", F.concat_ws(":", "m.kind", "m.value").alias("entity"), near.alias("near"))
    m = m.withColumn("context", F.xxhash64(F.transform("near", lambda s: s["value"])))
    return m.select("doc_id", "key", "entity", "context", F.explode("near").alias("w")).select("doc_id", "key", "entity", "context", term_of(F.col("w.value")).alias("term"), "w.start", "w.end").where("term <> ''")


def term_of(word: Column) -> Column:
    """Lower case, without what is neither letter nor digit at either end."""
    return F.regexp_replace(F.lower(word), r"^[^\p{L}\p{N}]++|[^\p{L}\p{N}]+$", "")


def same_row(a: DataFrame, b: DataFrame) -> Column:
    """Whether rows (doc_id, key) of ``a`` and (_id, _key) of ``b`` are the same."""
    return a["doc_id"].eqNullSafe(b["_id"]) & (a["key"] == b["_key"])


def renamed(rows: DataFrame) -> DataFrame:
    return rows.withColumnsRenamed({"doc_id": "_id", "key": "_key"})


def keyed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), text_or_empty(text_col).alias("text"))
    return rows.select("doc_id", F.xxhash64("text").alias("key"), "text")


def terms_in(texts: DataFrame) -> DataFrame:
    """One row for each row and different term of it."""
    words = F.array_distinct(F.regexp_extract_all("text", F.lit(WORD), F.lit(0)))
    return texts.select("doc_id", "key", F.explode(F.array_distinct(F.transform(words, term_of))).alias("term"))


def disclosures(docs: DataFrame, rows: DataFrame, near: DataFrame, surroundings_: int = SURROUNDINGS, disclosure: float = DISCLOSURE, bits: float = BITS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(entity, term, given, bits) of terms that disclose an entity; document counts cover the whole corpus."""
    entities = rows.where(F.size("mentions") > 0).select("doc_id", "key", F.explode(F.array_distinct(F.transform("mentions", lambda m: F.concat_ws(":", m["kind"], m["value"])))).alias("entity"))
    with_entity = entities.groupBy("entity").agg(F.count(F.lit(1)).alias("with_entity"))
    pairs = near.groupBy("entity", "term").agg(F.count_distinct("context").alias("contexts"))
    near_term = near.groupBy("term").agg(F.count_distinct("doc_id").alias("near_term"))
    # no more documents can have both than have the entity, and no fewer have the term than have it near any mention
    pairs = pairs.where(F.col("contexts") >= surroundings_).join(near_term, "term").join(with_entity, "entity").where(F.col("with_entity") >= F.lit(disclosure) * F.col("near_term"))
    pairs = settle(pairs.select("entity", "term", "with_entity"), "pairs")
    if pairs.isEmpty():
        return pairs.select("entity", "term", F.lit(0.0).alias("given"), F.lit(0.0).alias("bits"))
    texts = keyed(docs, id_col, text_col)
    with_term = terms_in(texts).join(pairs.select("term").distinct(), "term", "left_semi").groupBy("term").agg(F.count(F.lit(1)).alias("with_term"))
    pairs = settle(pairs.join(with_term, "term").where(F.col("with_entity") >= F.lit(disclosure) * F.col("with_term")), "pairs")
    # rows with such an entity, then those of them with the term as well
    asked = settle(renamed(entities.join(pairs.select("entity").distinct(), "entity", "left_semi").distinct()), "asked")
    ids = asked.select("_id", "_key").distinct()
    inside = terms_in(texts.join(ids, same_row(texts, ids), "left_semi")).join(pairs.select("term").distinct(), "term", "left_semi")
    both = inside.join(asked, same_row(inside, asked)).groupBy("entity", "term").agg(F.count(F.lit(1)).alias("together"))
    total = F.lit(float(max(1, docs.count())))
    rated = pairs.join(both, ["entity", "term"]).withColumn("given", F.col("together") / F.col("with_term"))
    rated = rated.withColumn("bits", F.log2(F.col("given") * total / F.col("with_entity")))
    return rated.where((F.col("given") >= disclosure) & (F.col("bits") >= bits)).select("entity", "term", "given", "bits")


def generalised(docs: DataFrame, rates: DataFrame, disclosure: float = DISCLOSURE, removal: float = REMOVAL, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(term, given, put): what takes the place of each term of ``rates`` (entity, term, given, bits).

    Beginnings are rated by pairs of a document and a different word of it: of all pairs whose word begins so, the share whose
    document has the entity.
    """
    terms = settle(rates.groupBy("term").agg(F.max("given").alias("given")), "terms")
    soft = terms.where(F.col("given") < removal)
    beginnings = lambda word: F.explode(F.transform(F.sequence(F.lit(1), F.length(word) - 1), lambda n: F.substring(word, F.lit(1), n)))
    long = rates.join(soft.select("term"), "term", "left_semi").where(F.length("term") > 1)
    asked = settle(long.select("entity", "term", beginnings(F.col("term")).alias("beginning")), "asked")
    if asked.isEmpty():
        return terms.withColumn("put", F.when(F.col("given") >= removal, "").otherwise("[TERM]"))
    texts, wanted = keyed(docs, id_col, text_col), asked.select("beginning").distinct()
    first = F.broadcast(wanted.where(F.length("beginning") == 1).withColumnRenamed("beginning", "first"))
    alike = terms_in(texts).where(F.length("term") > 0).withColumn("first", F.substring("term", 1, 1)).join(first, "first", "left_semi").drop("first")
    longest = asked.agg(F.max(F.length("beginning"))).first()[0]

    def begun(rows: DataFrame) -> DataFrame:
        """Rows with a word, for each asked beginning of it."""
        cut = F.transform(F.sequence(F.lit(1), F.least(F.length("term"), F.lit(longest))), lambda n: F.substring("term", F.lit(1), n))
        return rows.withColumn("beginning", F.explode(cut)).join(wanted, "beginning", "left_semi")

    every = begun(alike.groupBy("term").agg(F.count(F.lit(1)).alias("pairs"))).groupBy("beginning").agg(F.sum("pairs").alias("pairs"))
    rows = found(docs, id_col, text_col).where(F.size("mentions") > 0)
    holders = rows.select("doc_id", "key", F.explode(F.array_distinct(F.transform("mentions", lambda m: F.concat_ws(":", m["kind"], m["value"])))).alias("entity"))
    holders = settle(renamed(holders.join(asked.select("entity").distinct(), "entity", "left_semi").distinct()), "holders")
    both = alike.join(holders, same_row(alike, holders)).groupBy("entity", "term").agg(F.count(F.lit(1)).alias("together"))
    both = begun(both).groupBy("entity", "beginning").agg(F.sum("together").alias("together"))
    rated = asked.join(every, "beginning").join(both, ["entity", "beginning"], "left").withColumn("given", F.coalesce("together", F.lit(0)) / F.col("pairs"))
    safe = rated.groupBy("term", "beginning").agg(F.max("given").alias("given")).where(F.col("given") < disclosure)
    best = safe.groupBy("term").agg(F.max_by("beginning", F.length("beginning")).alias("beginning"))
    put = F.when(F.col("given") >= removal, "").otherwise(F.coalesce(F.concat("beginning", F.lit("*")), F.lit("[TERM]")))
    return terms.join(best, "term", "left").select("term", "given", put.alias("put"))


def occurrences(docs: DataFrame, terms: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, key, start, end, given, put: each word of any document that is one of ``terms`` (term, given, put)."""
    texts = keyed(docs, id_col, text_col)
    hit = settle(renamed(terms_in(texts).join(terms, "term", "left_semi").select("doc_id", "key").distinct()), "hit")
    chosen = texts.join(hit, same_row(texts, hit), "left_semi").dropDuplicates(["doc_id", "key"])
    pieces = chosen.select("doc_id", "key", F.posexplode(F.split("text", r"[\x20\x09-\x0D]", -1)).alias("at", "word"))
    before = Window.partitionBy("doc_id", "key").orderBy("at").rowsBetween(Window.unboundedPreceding, -1)  # the words of one text
    start = F.coalesce(F.sum(F.length("word") + 1).over(before), F.lit(0)).cast("int")
    words = pieces.withColumn("start", start).where("word <> ''").withColumn("end", F.col("start") + F.length("word"))
    return words.withColumn("term", term_of(F.col("word"))).join(terms, "term").select("doc_id", "key", "start", "end", "given", "put")


def marked(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", removal: float | None = None, **limits) -> DataFrame:
    """doc_id, key, spans of each kind, and ``terms``: spans of disclosing terms (start, end, given, put), all that there are.

    ``put`` is what a term gives way to, worked out where ``removal`` is given, else null."""
    rows = settle(found(docs, id_col, text_col), "found")
    near = settle(surroundings(rows), "surroundings")
    rates = settle(disclosures(docs, rows, near, id_col=id_col, text_col=text_col, **limits), "rates")
    if removal is None:
        terms = rates.groupBy("term").agg(F.max("given").alias("given")).withColumn("put", F.lit(None).cast("string"))
    else:
        terms = generalised(docs, rates, limits.get("disclosure", DISCLOSURE), removal, id_col, text_col)
    terms = settle(terms, "terms")
    hits = occurrences(docs, terms, id_col, text_col)
    hits = renamed(hits.groupBy("doc_id", "key").agg(F.array_sort(F.collect_list(F.struct("start", "end", "given", "put"))).alias("terms")))  # at most the words of one text
    joined = rows.join(hits, same_row(rows, hits), "left")
    return joined.select("doc_id", "key", *KINDS, F.coalesce("terms", F.array().cast("array<struct<start:int,end:int,given:double,put:string>>")).alias("terms"))


def _written(kind: str, spans: str) -> Column:
    return F.transform(spans, lambda s: F.concat_ws(":", F.lit(kind), s["start"].cast("string"), s["end"].cast("string")))


def spans(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **limits) -> DataFrame:
    """doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans, n_terms, n_removed (terms that all but name an entity)."""
    rows = marked(docs, id_col, text_col, **limits)
    base = F.concat(*[_written(k, k) for k in KINDS])
    return rows.select(
        "doc_id", *[F.size(k).cast("long").alias(f"n_{k}") for k in KINDS], F.sha2(F.concat_ws(",", base).cast("binary"), 256).alias("base_sha256"),
        F.concat_ws(",", F.concat(base, _written("term", "terms"))).alias("spans"), F.size("terms").cast("long").alias("n_terms"),
        F.size(F.filter("terms", lambda t: t["given"] >= REMOVAL)).cast("long").alias("n_removed"),
    )


def sanitise(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", removal: float = REMOVAL, **limits) -> DataFrame:
    """doc_id, text: entities replaced by their kind, disclosing terms removed or generalised; of overlapping spans the first counts, and what the others have beyond it goes as well."""
    rows = marked(docs, id_col, text_col, removal=removal, **limits)
    cut = F.array_sort(F.concat(
        *[F.transform(k, partial_of(lambda kind, s: F.struct(s["start"].alias("start"), s["end"].alias("end"), F.lit(f"[{kind.upper()}]").alias("put")), k)) for k in KINDS],
        F.transform("terms", lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), s["put"].alias("put"))),
    ))
    rows = rows.select(F.col("doc_id").alias("_id"), F.col("key").alias("_key"), cut.alias("cut")).where(F.size("cut") > 0).dropDuplicates(["_id", "_key"])
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), text_or_empty(text_col).alias("text")).withColumn("_k", F.xxhash64("text"))
    texts = texts.join(rows, texts["doc_id"].eqNullSafe(rows["_id"]) & (texts["_k"] == rows["_key"]), "left")
    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))

    def step(acc: Column, s: Column) -> Column:
        more = F.concat(acc["out"], F.substring(F.col("text"), acc["at"] + 1, s["start"] - acc["at"]), s["put"])
        late = s["start"] >= acc["at"]
        return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), F.when(late, more).otherwise(acc["out"]).alias("out"))

    built = F.aggregate("cut", start, step, lambda acc: F.concat(acc["out"], F.substring(F.col("text"), acc["at"] + 1, F.length("text"))))
    return texts.select("doc_id", F.coalesce(built, F.col("text")).alias("text"))
