r"""Personal data, and terms that give it away, found with Spark's own functions only.

Base spans come from four patterns. Spark gives matches without places, so a text is both searched for matches and split by the same
pattern, and the running lengths of the pieces and matches are the places. The patterns below match what the plain ones do, but
possessively and only from the start of a run of characters (or right after the last match), so a run of any length is read once.

Information-theoretic part: an accepted value is a protected entity, and so is what it has in common with others of its kind (a mail
domain, the beginning of a number), since single values are rare. A term is a run of letters outside e-mail addresses. Over the whole corpus n(e)
documents hold the entity, n(t) the term and n(t,e) both, wherever they stand in the text. The term discloses the entity when

- their smoothed pointwise mutual information log2(N n(t,e) / ((n(t) + SMOOTH) (n(e) + SMOOTH))) leaves no more than ``LEFT`` bits of the entity's information
  log2(N / (n(e) + SMOOTH)), at any size of the corpus, and
- chance can't explain it. Each document holds some of the corpus's rare words, so a rare word beside a value says nothing as such. A
  term falls k times on an entity's documents by chance with a probability of at most (2.718 n(t) q / k)^k, where q is these documents' part of
  all terms in all documents. The bits of that must exceed the bits that it takes to single out a term among those that are as frequent (to a
  power of two), and an entity among all, by ``MARGIN``: over the whole corpus fewer than one such pair is expected by chance. k counts sightings in different settings
  (the ``SETTING`` code points before the value) and in documents of different contents (the least hash of a document's terms, under each of ``SKETCHES`` seeds, is the
  same for near copies), so that copies of a passage or a document are one sighting, however many.

There is no least number of documents: one is enough where rare words are few. Every mention of a disclosing term, in whichever document, becomes
a span of kind ``term``. ``sanitised`` replaces values by their kind and removes disclosing terms.

Null texts are empty and have no spans. Rows that repeat get equal results; those that repeat an id with its text count once among an entity's documents. An empty table gives an empty result.
"""

from __future__ import annotations

import functools
import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from roadmend.llm.common import settle

LEFT, SMOOTH, MARGIN, LETTERS, SETTING, SKETCHES = 1.5, 0.5, 1.0, 3, 24, 3
#: Bits of the field that tells most terms which disclose nothing; bits that collide cost travel, never results.
FIELD = 1 << 20
KINDS = ["email", "ip", "card", "phone", "term"]
#: Patterns of the four kinds, and a cheap test that a text must pass to be searched for the kind.
PATTERNS = {
    "email": (r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++", r"@[A-Za-z0-9-]"),
    "ip": (r"(?:(?<![0-9])|\G)[0-9]++(?:\.[0-9]++){3}", r"[0-9]\.[0-9]"),
    "card": (r"[0-9](?:[\x20-]?+[0-9])++", r"[0-9]"),
    "phone": (r"\+[0-9][\x20().0-9-]+[0-9]", r"\+[0-9]"),
}
UPPER, SMALL = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def lower(c: Column) -> Column:
    return F.translate(c, UPPER, SMALL)


def digits(c: Column) -> Column:
    return F.regexp_replace(c, "[^0-9]", "")


def small_part(part: Column) -> Column:
    """Whether a run of digits is 255 at most."""
    bare = F.regexp_replace(part, "^0+", "")
    return F.when(F.length(bare) > 3, False).otherwise(F.concat(F.lit("0"), bare).try_cast("int") <= 255)


def luhn(number: Column) -> Column:
    at = F.sequence(F.lit(1), F.length(number))
    total = F.aggregate(at, F.lit(0), lambda s, i: s + weigh(F.substring(number, -i, F.lit(1)).try_cast("int"), i))
    return total % 10 == 0


def weigh(d: Column, i: Column) -> Column:
    return F.when(i % 2 == 1, d).when(d > 4, d * 2 - 9).otherwise(d * 2)


def accepted(kind: Column, match: Column) -> Column:
    n = F.length(digits(match))
    return (
        F.when(kind == "email", True)
        .when(kind == "ip", F.forall(F.split(match, r"\."), small_part))
        .when(kind == "card", F.when(n.between(12, 19), luhn(digits(match))).otherwise(False))
        .otherwise(n.between(9, 15))
    )


def keyed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """id, text and a key of the row's id and text; rows that repeat share it."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    return docs.select(F.col(id_col).alias("id"), text.alias("text"), F.xxhash64(F.col(id_col), text).alias("key"), F.crc32(text).alias("crc"))


def starts(gaps: str, hits: str) -> Column:
    """Where each match begins, from the lengths of the pieces between matches and the matches; summed inside the row."""
    none = F.struct(F.lit(0).alias("at"), F.array().cast("array<int>").alias("all"))

    def step(s: Column, i: Column) -> Column:
        begin = s["at"] + F.element_at(gaps, i)
        return F.struct((begin + F.length(F.element_at(hits, i))).alias("at"), F.concat(s["all"], F.array(begin)).alias("all"))

    return F.aggregate(F.sequence(F.lit(1), F.size(hits)), none, step, lambda s: s["all"])


def places(own: DataFrame, kind: str) -> DataFrame:
    """Accepted matches of one kind with their places, the entity's value and the hash of its setting."""
    pattern, test = PATTERNS[kind]
    gaps, hits = F.split("text", pattern, -1), F.regexp_extract_all("text", F.lit(pattern), F.lit(0))
    some = own.where(F.col("text").rlike(test)).withColumns({"gaps": F.transform(gaps, F.length), "hits": hits}).where(F.size("hits") > 0)
    rows = some.select("key", "crc", "text", F.inline(F.arrays_zip(starts("gaps", "hits").alias("start"), F.col("hits").alias("match"))))
    rows = rows.where(accepted(F.lit(kind), F.col("match"))).withColumn("end", F.col("start") + F.length("match"))
    value = lower(F.col("match")) if kind == "email" else F.col("match") if kind == "ip" else digits(F.col("match"))
    from_ = F.greatest(F.col("start") - SETTING, F.lit(0))
    setting = F.xxhash64(F.substring("text", from_ + 1, F.col("start") - from_))
    return rows.select("key", "crc", F.lit(kind).alias("kind"), "start", "end", F.concat(F.lit(f"{kind}:"), value).alias("value"), setting.alias("setting"))


def pool(value: Column) -> Column:
    """What an entity has in common with others: the domain of an address, the first two parts of an ip, the first six digits of a number."""
    return (
        F.when(F.startswith(value, F.lit("email:")), F.concat(F.lit("domain:"), F.substring_index(value, "@", -1)))
        .when(F.startswith(value, F.lit("ip:")), F.concat(F.lit("net-"), F.substring_index(value, ".", 2)))
        .otherwise(F.concat(F.lit("first-"), F.regexp_extract(value, "^[a-z]+:[0-9]{1,6}", 0)))
    )


def terms(text: Column) -> Column:
    """The distinct terms of a text. Only addresses hold letters, so other values need no mask."""
    pattern, test = PATTERNS["email"]
    bare = F.when(text.rlike(test), F.regexp_replace(text, pattern, " ")).otherwise(text)
    return F.array_distinct(F.filter(F.split(lower(bare), r"\P{L}+"), lambda x: F.length(x) >= LETTERS))


def mentions(texts: DataFrame) -> DataFrame:
    """(key, crc, start, end) wherever one of ``told``, a text's disclosing terms, stands in it."""
    address = PATTERNS["email"][0]
    # addresses are matched first, so that no term is found in one; a term ends where a run of letters or the part before an address does
    pattern = F.concat(F.lit(address + r"|(?:(?<!\p{L})|\G)(?i:"), F.array_join("told", "|"), F.lit(r")(?:(?!\p{L})|(?=" + address + "))"))
    some = texts.withColumn("pattern", pattern)
    some = some.withColumns({"gaps": F.transform(F.split("text", F.col("pattern"), -1), F.length), "hits": F.regexp_extract_all("text", F.col("pattern"), F.lit(0))}).where(F.size("hits") > 0)
    rows = some.select("key", "crc", F.inline(F.arrays_zip(starts("gaps", "hits").alias("start"), F.col("hits").alias("match"))))
    return rows.where(~F.contains("match", F.lit("@"))).select("key", "crc", "start", (F.col("start") + F.length("match")).alias("end"))


def rated(own: DataFrame, spans: DataFrame) -> DataFrame:
    """(entity, term, n_te, k, n_e, n_t, pmi, info, chance) of terms that leave ``LEFT`` bits of the entity at most; ``chance`` is the base-two logarithm of
    the pairs that chance would be expected to make at least so strong. Entities for which no term can pass are left out before any pair is made."""
    each = own.select(F.explode(terms(F.col("text"))).alias("term"))
    n_t = settle(each.groupBy("term").agg(F.count("*").alias("n_t")), "terms")
    totals = n_t.agg(F.sum("n_t")).first()[0] or 1
    rows = own.count()
    # a row for each power of two
    size = F.floor(F.log2("n_t")).cast("int")
    alike = {r["size"]: math.log2(r["alike"]) for r in n_t.groupBy(size.alias("size")).agg(F.count("*").alias("alike")).collect()}
    entities = F.explode(F.array_distinct(F.array(F.col("value"), pool(F.col("value")))))
    holds = settle(spans.select("key", "crc", "setting", entities.alias("entity")).groupBy("key", "crc", "entity").agg(F.min("setting").alias("setting")), "entities")
    # the documents that can hold a value; the join keeps those that do
    can = F.col("text").rlike(PATTERNS["email"][1]) | F.col("text").rlike(PATTERNS["ip"][1]) | F.col("text").rlike(r"[0-9](?:[^0-9\p{L}]*+[0-9]){8}")
    able = own.where(can).select("key", "crc", terms(F.col("text")).alias("terms"))
    able = settle(able.join(holds.select("key", "crc").distinct(), ["key", "crc"], "left_semi").dropDuplicates(["key", "crc"]), "holders")
    seeded = lambda i: lambda t: F.xxhash64(F.lit(i), t)
    sights = ["setting", *(f"s{i}" for i in range(SKETCHES))]
    sketch = [F.array_min(F.transform("terms", seeded(i))).alias(f"s{i}") for i in range(SKETCHES)]
    holds = settle(holds.join(able.select("key", "crc", F.size("terms").alias("size"), *sketch), ["key", "crc"]), "sights")
    n_e = settle(holds.groupBy("entity").agg(F.count("*").alias("n_e"), F.sum("size").alias("held")).where(F.col("n_e") < rows), "n_e")
    kinds = max(1, n_e.count())

    def chance(k: Column, n_t: Column, bits: Column) -> Column:
        return k * (F.log2(n_t * F.col("held") / (F.lit(float(totals)) * k)) + F.lit(math.log2(math.e))) + bits + F.lit(math.log2(kinds))

    # the frequencies of terms that can pass with an entity, were they in as many of its documents as can be: most values stand in one document and have none
    passes = [F.when(chance(F.least(F.col("n_e").cast("double"), F.lit(2.0 ** (b + 1) - 1)), F.lit(2.0**b), F.lit(bits)) <= -MARGIN, 2.0**b) for b, bits in sorted(alike.items())]
    hopeful = n_e.withColumns({"least": F.coalesce(*passes, F.lit(None)), "most": F.col("n_e") * 2.0**LEFT}).where("least <= most").select("entity", "least", "most")
    hopeful = settle(hopeful, "hopeful")
    rarest = hopeful.agg(F.min("least")).first()[0]
    each = able.select("key", "crc", F.explode("terms").alias("term")).join(n_t.where(F.col("n_t") >= F.lit(rarest)), "term")
    pairs = holds.join(hopeful, "entity").join(each, ["key", "crc"]).where(F.col("n_t").between(F.col("least"), F.col("most")))
    met = pairs.groupBy("entity", "term", *sights).agg(F.count("*").alias("n"), F.max("n_t").alias("n_t"))
    n_te = met.groupBy("entity", "term").agg(F.sum("n").alias("n_te"), F.max("n_t").alias("n_t"), *(F.count_distinct(c).alias(c) for c in sights)).withColumn("k", F.least(*sights)).drop(*sights)
    info = F.log2(F.lit(float(rows)) / (F.col("n_e") + SMOOTH))
    pmi = F.log2(F.lit(float(rows)) * F.col("n_te") / ((F.col("n_t") + SMOOTH) * (F.col("n_e") + SMOOTH)))
    out = n_te.join(n_e, "entity").withColumns({"pmi": pmi, "info": info, "size": size}).where(F.col("pmi") >= F.col("info") - LEFT)
    bits = F.element_at(F.create_map(*(F.lit(x) for b in alike.items() for x in b)), F.col("size")) if alike else F.lit(0.0)
    return out.withColumn("chance", chance(F.col("k"), F.col("n_t"), bits)).drop("size", "held")


def disclosing(own: DataFrame, spans: DataFrame) -> DataFrame:
    """(key, crc, start, end) of all mentions of terms that disclose an entity."""
    told = rated(own, spans).where(F.col("chance") <= -MARGIN)
    told = settle(told.select("term").distinct(), "told")
    slot = F.pmod(F.xxhash64("term"), F.lit(FIELD))
    cells = told.groupBy(F.shiftright(slot, 6).alias("id")).agg(F.bit_or(F.expr(f"shiftleft(1L, cast(pmod(xxhash64(term), {FIELD}L) & 63 as int))")).alias("bits"))
    every = own.sparkSession.range(FIELD // 64).join(cells, "id", "left").select("id", F.coalesce("bits", F.lit(0)).cast("long").alias("bits"))
    field = every.agg(F.transform(F.array_sort(F.collect_list(F.struct("id", "bits"))), lambda c: c["bits"]).alias("field"))
    each = own.select("key", F.explode(terms(F.col("text"))).alias("term"))
    may = each.where(F.getbit(F.element_at(field.scalar(), (F.shiftright(slot, 6) + 1).cast("int")), slot.bitwiseAND(F.lit(63)).cast("int")) == 1)
    marked = settle(may.join(told, "term").groupBy("key").agg(F.collect_set("term").alias("told")), "marked")
    return mentions(own.select("key", "crc", "text").join(marked, "key")).distinct()


def find(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: id, key, crc and ``found``, its spans (start, kind's number, end) in order."""
    own = keyed(docs, id_col, text_col)
    some = places(own, "email")
    for kind in ("ip", "card", "phone"):
        some = some.unionByName(places(own, kind))
    spans = settle(some.distinct(), "spans")
    nth = F.array_position(F.array(*map(F.lit, KINDS)), F.col("kind")).cast("int") - 1
    every = spans.select("key", "crc", "start", nth.alias("nth"), "end").unionByName(disclosing(own, spans).select("key", "crc", "start", F.lit(4).alias("nth"), "end"))
    each = every.groupBy("key", "crc").agg(F.array_sort(F.collect_list(F.struct("start", "nth", "end"))).alias("found"))
    return own.select("id", "key", "crc").join(each, ["key", "crc"], "left").withColumn("found", F.coalesce("found", F.array().cast("array<struct<start:int,nth:int,end:int>>")))


def written(spans: Column) -> Column:
    name = lambda s: F.concat_ws(":", F.element_at(F.array(*map(F.lit, KINDS)), s["nth"] + 1), s["start"].cast("string"), s["end"].cast("string"))
    return F.concat_ws(",", F.transform(spans, name))


def digest(found: DataFrame, id_col: str = "doc_id") -> DataFrame:
    count = lambda k: F.size(F.filter("found", lambda s: s["nth"] == k)).cast("long")
    return found.select(
        F.col("id").alias(id_col), *(count(k).alias(f"n_{KINDS[k]}") for k in range(5)), F.sha2(written(F.filter("found", lambda s: s["nth"] < 4)), 256).alias("base_sha256"), written(F.col("found")).alias("spans")
    )


def sanitised(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents with values replaced by their kind in angle brackets and disclosing terms removed; where spans overlap, the first stands."""
    own = docs.withColumns({"_key": F.xxhash64(F.col(id_col), F.coalesce(F.col(text_col), F.lit(""))), "_crc": F.crc32(F.coalesce(F.col(text_col), F.lit("")))})
    spans = find(docs, id_col=id_col, text_col=text_col).where(F.size("found") > 0).select(F.col("key").alias("_key"), F.col("crc").alias("_crc"), F.col("found").alias("_found")).distinct()
    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("done"))
    label = lambda s: F.when(s["nth"] == 4, "").otherwise(F.concat(F.lit("<"), F.element_at(F.array(*map(F.lit, KINDS)), s["nth"] + 1), F.lit(">")))
    kept = lambda a, s: F.concat(a["done"], F.substring(F.col(text_col), a["at"] + 1, s["start"] - a["at"]), label(s))
    new = F.aggregate("_found", start, lambda a, s: F.when(s["start"] < a["at"], a).otherwise(F.struct(s["end"].alias("at"), kept(a, s).alias("done"))), lambda a: F.concat(a["done"], F.substring(F.col(text_col), a["at"] + 1, F.length(text_col))))
    return own.join(spans, ["_key", "_crc"], "left").withColumn(text_col, F.when(F.col("_found").isNull(), F.col(text_col)).otherwise(new)).select(*docs.columns)
