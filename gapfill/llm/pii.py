"""Personal data: patterns, and the terms that give an entity away.

Patterns find e-mail addresses, IP addresses, card numbers and phone numbers. Beyond them, terms can reveal whom a text is about, or
that it holds personal data at all: how strongly is estimated from co-occurrence over the whole corpus, for every single entity (a
value) and for each kind of entity as a whole. Counts are of different texts, as copies are no evidence. With N texts, of which f(e)
mention entity e, f(t) contain term t, and c have t anywhere outside a mention of e, let p = f(e) / N. A text with t mentions e with
the probability q = (c + s p) / (f(t) + s), shrunk towards p by `SHRINK` texts, s. The information that t gives about e is log(q / p); e itself
carries log(1 / p). Their ratio times the discounts c / (c + 1) and m / (m + 1), m the lesser of f(e) and f(t), is the disclosure of
e by t: rare pairs count for less, none is left out. From `REMOVE` on a term is removed, from `GENERALISE` on it is generalised: terms that
disclose a value in the texts that mention it, terms that disclose a kind (as whole runs of letters) wherever they stand.

Only built-in functions are used. Positions come from the lengths of matches and of what lies between them. Patterns
are written without backtracking where that changes nothing, so that long runs neither take quadratic time nor exhaust the stack.

Defined results: a null text is empty; lengths and positions are in code points; an entity is its kind and value (e-mails in lower case, numbers
by their digits); a run of letters that goes on beyond a mention counts without it; repeated rows get equal spans; an empty table gives no rows;
extra columns take no part.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from gapfill.llm.common import MOST_BROADCAST, broadcast_if_small, join_hot_safe, staged, table, text_or_empty

#: Kinds in the order in which spans of one start are listed; the last two are what the estimates add.
KINDS = ("email", "ip", "card", "phone", "term", "hint")
#: The entity that stands for all values of a kind; no value looks like it.
ANY = "*"
#: Texts by which an estimate is shrunk.
SHRINK = 10.0
REMOVE = 0.75
GENERALISE = 0.5

#: Matches whose places are gathered in one go.
PLACES_AT_ONCE = 128

_LOCAL = "[A-Za-z0-9._%+-]"
# \G and the look-behind let a match begin where the last one ended or a run begins, as only such places can match
EMAIL = rf"(?:\G|(?<!{_LOCAL})){_LOCAL}++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"(?:\G|(?<![0-9]))[0-9]++(?:\.[0-9]++)(?:\.[0-9]++)(?:\.[0-9]++)"
CARD = r"[0-9](?:[\x20-]?[0-9])++"
PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"
TERM = r"\p{L}{2,}"


def _places(text: Column, pattern: str, wanted=None) -> Column:
    """Array of (start, end, value) of the leftmost non-overlapping matches; only of those whose value is `wanted`, if that is given."""
    values = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    gaps = F.split(text, pattern, -1)
    pairs = F.zip_with(F.slice(gaps, F.lit(1), F.size(values)), values, lambda g, v: F.struct(F.length(g).alias("gap"), v.alias("value")))
    nothing = F.struct(F.lit(0).alias("at"), F.expr("cast(array() as array<struct<start: int, end: int, value: string>>)").alias("out"))

    def step(acc, x):
        start = acc["at"] + x["gap"]
        end = start + F.length(x["value"])
        more = F.concat(acc["out"], F.array(F.struct(start.alias("start"), end.alias("end"), x["value"].alias("value"))))
        return F.struct(end.alias("at"), (more if wanted is None else F.when(wanted(x["value"]), more).otherwise(acc["out"])).alias("out"))

    # an array that grows by one is copied each time, so places are gathered in parts, and the parts then moved to where they begin
    parts = F.transform(F.sequence(F.lit(0), F.floor((F.size(values) - 1) / PLACES_AT_ONCE).cast("int")), lambda k: F.slice(pairs, k * PLACES_AT_ONCE + 1, F.lit(PLACES_AT_ONCE)))
    parts = F.transform(parts, lambda p: F.aggregate(p, nothing, step))

    def moved(acc, part):
        there = F.transform(part["out"], lambda m: F.struct((m["start"] + acc["at"]).alias("start"), (m["end"] + acc["at"]).alias("end"), m["value"].alias("value")))
        return F.struct((acc["at"] + part["at"]).alias("at"), F.concat(acc["out"], F.array(there)).alias("out"))

    start = F.struct(F.lit(0).alias("at"), F.expr("cast(array() as array<array<struct<start: int, end: int, value: string>>>)").alias("out"))
    return F.when(F.size(values) > 0, F.flatten(F.aggregate(parts, start, moved)["out"])).otherwise(nothing["out"])


def _digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def _luhn(digits: Column) -> Column:
    def weigh(i: Column) -> Column:
        d = F.substr(digits, F.length(digits) - i, F.lit(1)).cast("int")
        return F.when(i % 2 == 0, d).otherwise(F.when(d > 4, 2 * d - 9).otherwise(2 * d))

    return F.aggregate(F.sequence(F.lit(0), F.length(digits) - 1), F.lit(0), lambda acc, i: acc + weigh(i)) % 10 == 0


def _valid(kind: str, value: Column) -> Column:
    if kind == "ip":
        return F.forall(F.split(value, r"\."), lambda p: p.cast("double") <= 255)
    if kind == "card":
        digits = _digits(value)
        return F.length(digits).between(12, 19) & _luhn(digits)
    if kind == "phone":
        return F.length(_digits(value)).between(9, 15)
    return F.lit(True)


def base_spans(text: Column) -> Column:
    """Sorted array of (start, rank of the kind, end, value)."""
    kinds = (("email", EMAIL, F.contains(text, F.lit("@"))), ("ip", IP, text.rlike(r"[0-9]\.[0-9]")), ("card", CARD, text.rlike("[0-9]")), ("phone", PHONE, F.contains(text, F.lit("+"))))
    empty = F.expr("cast(array() as array<struct<start: int, rank: int, end: int, value: string>>)")
    parts = []
    for rank, (kind, pattern, possible) in enumerate(kinds):
        found = F.filter(_places(text, pattern), lambda m: _valid(kind, m["value"]))
        found = F.transform(found, lambda m: F.struct(m["start"].alias("start"), F.lit(rank).alias("rank"), m["end"].alias("end"), m["value"].alias("value")))
        parts.append(F.when(possible, found).otherwise(empty))
    return F.array_sort(F.concat(*parts))


def spans_text(spans: Column) -> Column:
    """kind:start:end, comma-joined, of an array of (start, rank, end)."""
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.element_at(names, s["rank"] + 1), s["start"], s["end"])), ",")


def _entity(kind: Column, value: Column) -> Column:
    """What mentions of one entity have in common."""
    return F.when(kind == 0, F.lower(value)).when(kind == 1, value).otherwise(_digits(value))


def _terms(text: Column) -> Column:
    return F.transform(_places(text, TERM), lambda m: F.struct(F.lower(m["value"]).alias("term"), m["start"].alias("start"), m["end"].alias("end")))


def _apart(a: Column, b: Column) -> Column:
    return (a["end"] <= b["start"]) | (b["end"] <= a["start"])


def with_mentions(docs: DataFrame) -> DataFrame:
    """doc_id, t1, t2 (hashes of the text), spans, whom each span mentions and where, and the text if there are any."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text"))
    rows = rows.select("doc_id", "text", F.xxhash64("text").alias("t1"), F.xxhash64("text", F.lit(1)).alias("t2"), base_spans(F.col("text")).alias("spans"))
    plain = F.transform("spans", lambda s: F.struct(s["start"].alias("start"), s["rank"].alias("rank"), s["end"].alias("end")))
    mentions = F.transform("spans", lambda s: F.struct(s["rank"].alias("kind"), _entity(s["rank"], s["value"]).alias("entity"), s["start"].alias("start"), s["end"].alias("end")))
    return rows.select("doc_id", "t1", "t2", plain.alias("spans"), mentions.alias("mentions"), F.when(F.size("spans") > 0, F.col("text")).alias("text"))


def mentioning(rows: DataFrame) -> DataFrame:
    """t1, t2, mentions, text of each different text that mentions an entity; `rows` from `with_mentions`."""
    return rows.filter(F.size("mentions") > 0).groupBy("t1", "t2").agg(F.first("mentions").alias("mentions"), F.first("text").alias("text"))


def by_kind(texts: DataFrame) -> DataFrame:
    """`texts` with every mention as one of its kind."""
    kinds = F.transform("mentions", lambda m: F.struct(m["kind"].alias("kind"), F.lit(ANY).alias("entity"), m["start"].alias("start"), m["end"].alias("end")))
    return texts.withColumn("mentions", kinds)


def entity_terms(texts: DataFrame, entities: DataFrame) -> DataFrame:
    """t1, t2, mentions, kind, entity, runs, cut: for each text and each of the `entities` in it the runs of letters apart from a mention of it, and what mentions leave of others."""
    wanted = broadcast_if_small(entities.select("kind", "entity"), entities.count())
    inside = texts.select("t1", "t2", F.explode("mentions").alias("m")).select("t1", "t2", "m.*").join(wanted, ["kind", "entity"], "left_semi")
    inside = inside.groupBy("t1", "t2").agg(F.collect_list(F.struct("kind", "entity", "start", "end")).alias("wanted"))
    text = F.col("text")
    # runs are worked out once a text, before its entities are dealt out
    whole = texts.join(inside, ["t1", "t2"]).select("t1", "t2", "mentions", "wanted", text, _terms(text).alias("all"))
    each = whole.withColumn("e", F.explode(F.array_distinct(F.transform("wanted", lambda m: F.struct(m["kind"].alias("kind"), m["entity"].alias("entity"))))))
    own = F.filter("wanted", lambda m: (m["kind"] == F.col("e.kind")) & (m["entity"] == F.col("e.entity")))
    none = F.expr("cast(array() as array<struct<term: string, start: int, end: int>>)")

    def piece(first: Column, last: Column) -> Column:
        return F.struct(F.lower(F.substr(text, first + 1, last - first)).alias("term"), first.alias("start"), last.alias("end"))

    def cut(m: Column) -> Column:
        left = F.transform(F.filter("all", lambda w: (w["start"] <= m["start"] - 2) & (w["end"] > m["start"])), lambda w: piece(w["start"], m["start"]))
        right = F.transform(F.filter("all", lambda w: (w["end"] >= m["end"] + 2) & (w["start"] < m["end"])), lambda w: piece(m["end"], w["end"]))
        crossed = lambda at: F.substr(text, at, F.lit(2)).rlike(r"^\p{L}{2}$")
        return F.when(crossed(m["start"]) | crossed(m["end"]), F.concat(left, right)).otherwise(none)

    each = each.withColumn("own", own)
    runs = F.filter("all", lambda w: F.exists("own", lambda m: _apart(m, w)))
    return each.select("t1", "t2", "mentions", "e.kind", "e.entity", runs.alias("runs"), F.flatten(F.transform("own", cut)).alias("cut"))


def _words(text: Column) -> Column:
    return F.explode(F.array_distinct(F.regexp_extract_all(F.lower(text), F.lit(TERM), F.lit(0))))


def _hashed(docs: DataFrame) -> DataFrame:
    text = text_or_empty()
    return docs.select(F.xxhash64(text).alias("t1"), F.xxhash64(text, F.lit(1)).alias("t2"), text.alias("text"))


def texts_by_term(docs: DataFrame, copies: DataFrame, wanted: DataFrame, n_wanted: int, n_rows: int) -> DataFrame:
    """term, f_t: the number of different texts that hold each wanted term; `copies` (t1, t2, copies) names the texts that stand on several rows.

    One pass over all words, which are counted by each task before they are shuffled. Of equal texts each row counts for its share.
    """
    rows = join_hot_safe(_hashed(docs), copies, ["t1", "t2"], "copies", n_rows // 200 + 1)
    words = rows.select(F.coalesce(1 / F.col("copies"), F.lit(1.0)).alias("part"), _words(F.col("text")).alias("term"))
    few = n_wanted <= MOST_BROADCAST
    if few:
        words = words.join(F.broadcast(wanted), "term", "left_semi")
    counts = words.groupBy("term").agg(F.round(F.sum("part")).alias("f_t"))
    return counts if few else counts.join(wanted, "term", "left_semi")


def disclosures(docs: DataFrame, rows: DataFrame, texts: DataFrame, shrink: float = SHRINK, remove: float = REMOVE, generalise: float = GENERALISE) -> DataFrame:
    """kind, entity, term, level (4 removed, 5 generalised), disclosure; `rows` from `with_mentions`, `texts` from `mentioning`."""
    per_text = rows.groupBy("t1", "t2").agg(F.count("*").alias("copies"))
    n, n_rows = (x or 0 for x in per_text.agg(F.count("*"), F.sum("copies")).first())
    copies = staged(per_text.filter("copies > 1"), "pii-copies")
    both = texts.select("t1", "t2", "mentions").unionByName(by_kind(texts).select("t1", "t2", "mentions"))
    seen = both.select("t1", "t2", F.explode("mentions").alias("m")).select("t1", "t2", "m.kind", "m.entity").distinct()
    discount = lambda x: x / (x + 1)
    # an entity or a pair that no f(t) can lift to the lower threshold is not followed further
    entities = seen.groupBy("kind", "entity").agg(F.count("*").alias("f_e")).filter(discount(F.col("f_e")) * discount(F.col("f_e")) >= generalise)
    entities = staged(entities, "pii-entities")
    found = entity_terms(texts, entities).unionByName(entity_terms(by_kind(texts), entities.filter(F.col("entity") == ANY)))
    # one row for each text, entity and term; counted by each task before they are shuffled
    pairs = found.select("kind", "entity", F.explode(F.array_distinct(F.transform(F.concat("runs", "cut"), lambda w: w["term"]))).alias("term"))
    pairs = pairs.groupBy("kind", "entity", "term").agg(F.count("*").alias("c")).join(entities, ["kind", "entity"])
    p, c, f_e = F.col("f_e") / F.lit(float(max(n, 1))), F.col("c"), F.col("f_e")

    def disclosure(f_t: Column, least: Column) -> Column:
        share = F.log((c + shrink * p) / (f_t + shrink) / p) / -F.log(p)
        return F.when(p < 1, share * discount(c) * discount(least)).otherwise(F.lit(0.0))

    pairs = staged(pairs.filter(disclosure(c, f_e) >= generalise), "pii-pairs")
    f_t = texts_by_term(docs, copies, pairs.select("term").distinct(), pairs.count(), n_rows)
    out = pairs.join(f_t, "term").withColumn("disclosure", disclosure(F.col("f_t"), F.least("f_e", "f_t")))
    out = out.withColumn("level", F.when(F.col("disclosure") >= remove, 4).when(F.col("disclosure") >= generalise, 5))
    return out.filter("level is not null").select("kind", "entity", "term", "level", "disclosure")


def telling_places(docs: DataFrame, terms: DataFrame) -> DataFrame:
    """t1, t2, start, end, level: where whole runs of letters are one of the terms (term, level) in any text."""
    side = broadcast_if_small(terms, terms.count())
    hits = _hashed(docs).select("t1", "t2", _words(F.col("text")).alias("term")).join(side, "term")
    hits = hits.groupBy("t1", "t2").agg(F.map_from_entries(F.collect_set(F.struct("term", "level"))).alias("levels"))
    hits = staged(hits, "pii-hits")
    texts = _hashed(docs).join(broadcast_if_small(hits, hits.count()), ["t1", "t2"])
    levels = F.col("levels")
    places = _places(F.col("text"), TERM, lambda v: F.map_contains_key(levels, F.lower(v)))
    places = texts.select("t1", "t2", "levels", F.explode(places).alias("x"))
    return places.select("t1", "t2", "x.start", "x.end", F.element_at(levels, F.lower("x.value")).alias("level"))


def find(docs: DataFrame, **thresholds) -> DataFrame:
    """doc_id, t1, t2, base, all_spans: arrays of (start, rank, end), base spans alone and with those that disclose."""
    rows = staged(with_mentions(docs), "pii-mentions")
    texts = staged(mentioning(rows), "pii-texts")
    telling = staged(disclosures(docs, rows, texts, **thresholds), "pii-disclosures")
    values = telling.filter(F.col("entity") != ANY)
    side = broadcast_if_small(values.select("kind", "entity", "term", "level"), values.count())
    places = F.filter(F.concat("runs", "cut"), lambda w: F.forall("mentions", lambda m: _apart(m, w)))
    places = entity_terms(texts, values.select("kind", "entity").distinct()).select("t1", "t2", "kind", "entity", F.explode(places).alias("x"))
    places = places.select("t1", "t2", "kind", "entity", "x.term", "x.start", "x.end").join(side, ["kind", "entity", "term"])
    kinds = telling.filter(F.col("entity") == ANY).groupBy("term").agg(F.min("level").alias("level"))
    places = places.select("t1", "t2", "start", "end", "level").unionByName(telling_places(docs, staged(kinds, "pii-kinds")))
    # one entity may call for removal where another is content with less
    places = places.groupBy("t1", "t2", "start", "end").agg(F.min("level").alias("rank"))
    extra = staged(places.groupBy("t1", "t2").agg(F.collect_list(F.struct("start", "rank", "end")).alias("extra")), "pii-extra")
    joined = rows.select("doc_id", "t1", "t2", "spans").join(broadcast_if_small(extra, extra.count()), ["t1", "t2"], "left")
    none = F.expr("cast(array() as array<struct<start: int, rank: int, end: int>>)")
    # what lies inside a base span is covered already
    free = F.filter(F.coalesce("extra", none), lambda x: ~F.exists("spans", lambda s: (s["start"] < x["end"]) & (x["start"] < s["end"])))
    return joined.select("doc_id", "t1", "t2", F.col("spans").alias("base"), F.array_sort(F.concat("spans", free)).alias("all_spans"))


def sanitised(docs: DataFrame, **options) -> DataFrame:
    """doc_id, text, clean_text: base spans replaced by their kind, generalised terms by [TERM], removed ones by nothing."""
    spans = find(docs, **options).select("t1", "t2", "all_spans").groupBy("t1", "t2").agg(F.first("all_spans").alias("all_spans"))
    rows = docs.select("doc_id", "text", text_or_empty().alias("whole"))
    rows = rows.withColumn("t1", F.xxhash64("whole")).withColumn("t2", F.xxhash64("whole", F.lit(1))).join(spans, ["t1", "t2"], "left")
    text = F.col("whole")
    marks = F.array(*[F.lit(m) for m in ("[EMAIL]", "[IP]", "[CARD]", "[PHONE]", "", "[TERM]")])

    def step(acc, s):
        # of overlapping spans the later one only adds what goes beyond
        between = F.when(s["start"] > acc["at"], F.substr(text, acc["at"] + 1, s["start"] - acc["at"])).otherwise(F.lit(""))
        mark = F.when(s["start"] >= acc["at"], F.element_at(marks, s["rank"] + 1)).otherwise(F.lit(""))
        return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), F.concat(acc["out"], between, mark).alias("out"))

    folded = F.aggregate("all_spans", F.struct(F.lit(0).alias("at"), F.lit("").alias("out")), step)
    clean = F.concat(folded["out"], F.substr(text, folded["at"] + 1, F.greatest(F.length(text) - folded["at"], F.lit(0))))
    return rows.select("doc_id", "text", F.when(F.col("text").isNull(), None).otherwise(clean).alias("clean_text"))


def op3_pii_sanitisation(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find(table(spark, sf_dir, "documents"))
    count = lambda r: F.size(F.filter("base", lambda s: s["rank"] == r)).cast("long")
    counts = [count(r).alias(f"n_{k}") for r, k in enumerate(KINDS[:4])]
    return found.select("doc_id", *counts, F.sha2(spans_text(F.col("base")).cast("binary"), 256).alias("base_sha256"), spans_text(F.col("all_spans")).alias("spans"), F.size("all_spans").cast("long").alias("n_spans"))
