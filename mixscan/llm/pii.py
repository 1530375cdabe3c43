"""Personal data: pattern matches, and terms that reveal them by corpus co-occurrence, with DataFrame operations only.

Base spans come from four patterns, in the linear form that Java's engine needs (a match starts where a run of its
characters starts or where the last match ended, so no start inside a failed run is tried again). What a base span
holds is a protected entity. Terms (words of four letters or more, outside e-mail addresses) of the texts that hold
an entity may reveal it: over the distinct texts of the corpus, with N texts, c(e) of them holding the entity, c(t)
the term, and c(e, t) both, the share of the entity's information that the term discloses is
log(c(e, t) N / (c(e) c(t))) / log(N / c(e)), 1 if the term occurs with that entity only. A term that shares at least
SUPPORT different texts with an entity is removed where the share reaches REMOVE, generalised where it reaches
GENERALISE, wherever it stands in the texts that hold the entity. c(t) comes from one count of all texts' terms, which
each task aggregates before its terms travel.

Defined results: null and empty texts have no spans; equal texts count once in the statistics and get equal spans;
repeated rows repeat; null ids stay null; an empty table gives no rows; ties need no order, as sets decide; other
columns pass through or are ignored, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from mixscan.llm import clusters
from mixscan.llm.common import address, stage, text_of, unstage, whole_row

# The kinds, in their order, and their patterns.
KINDS = ("email", "ip", "card", "phone")
JAVA = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9]++(?:[\x20-][0-9]++)*+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
PLAIN = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+",
    "card": r"[0-9](?:[\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
HINTS = {"email": "@", "ip": ".", "card": None, "phone": "+"}
_PART = "0*(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[0-9]{1,2})"
IP = rf"^{_PART}(?:\.{_PART}){{3}}$"
TERM = r"\p{L}{4,}"
TAGS = {"email": "[EMAIL]", "ip": "[IP]", "card": "[CARD]", "phone": "[PHONE]", "term": "[TERM]", "gone": ""}

SUPPORT = 3
REMOVE, GENERALISE = 0.9, 0.7
#: Pairs, terms or documents that may be broadcast (tens of bytes each); more are joined by a shuffle.
BROADCAST_ROWS = 100_000


def found_spans(text: Column, pattern: str, kind: str) -> Column:
    """array<struct<kind, start, end, value>>: the leftmost matches, in code points."""
    values, between = F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), F.split(text, pattern, -1)
    steps = F.zip_with(F.slice(between, 1, F.size(values)), values, lambda b, v: F.struct(F.length(b).cast("long").alias("skip"), v.alias("value")))
    empty = F.array().cast("array<struct<kind:string,start:long,end:long,value:string>>")

    def take(acc: Column, x: Column) -> Column:
        start = acc["at"] + x["skip"]
        end = start + F.length(x["value"])
        own = F.struct(F.lit(kind).alias("kind"), start.alias("start"), end.alias("end"), x["value"].alias("value"))
        return F.struct(end.alias("at"), F.concat(acc["out"], F.array(own)).alias("out"))

    return F.aggregate(steps, F.struct(F.lit(0).cast("long").alias("at"), empty.alias("out")), take, lambda acc: acc["out"])


def _digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def _luhn(digits: Column) -> Column:
    places = F.transform(F.split(F.reverse(digits), ""), lambda d, i: F.when(d == "", 0).when(i % 2 == 0, d.cast("int")).otherwise((d.cast("int") * 2) % 10 + F.floor(d.cast("int") / 5)))
    return F.aggregate(places, F.lit(0).cast("long"), lambda s, d: s + d) % 10 == 0


def _real(kind: str, value: Column) -> Column:
    digits = _digits(value)
    return {
        "email": F.lit(True),
        "ip": value.rlike(IP),
        "card": F.when(F.length(digits).between(16, 19), _luhn(digits)).otherwise(False),
        "phone": F.length(digits).between(8, 15),
    }[kind]


def _checked(kind: str):
    return lambda s: _real(kind, s["value"])


def base_spans(text: Column) -> Column:
    """All base spans of a text, by kind and then start."""
    none = F.array().cast("array<struct<kind:string,start:long,end:long,value:string>>")
    parts = []
    for kind in KINDS:
        found = F.filter(found_spans(text, JAVA[kind], kind), _checked(kind))
        near = text.contains(HINTS[kind]) if HINTS[kind] else text.rlike("[0-9]")
        parts.append(F.when(near, found).otherwise(none))
    return F.concat(*parts)


def _entity(span: Column) -> Column:
    plain = F.when(span["kind"] == "email", F.lower(span["value"])).when(span["kind"] == "ip", span["value"]).otherwise(_digits(span["value"]))
    return F.concat(span["kind"], F.lit(":"), plain)


def _masked(text: Column) -> Column:
    """The text with blanks for its e-mail addresses, the only base spans that hold letters."""
    between, values = F.split(text, JAVA["email"], -1), F.regexp_extract_all(text, F.lit(JAVA["email"]), F.lit(0))
    blank = F.array_join(F.zip_with(between, values, lambda b, v: F.concat(b, F.coalesce(F.repeat(F.lit(" "), F.length(v)), F.lit("")))), "")
    return F.when(text.contains(HINTS["email"]), blank).otherwise(text)


def _terms(masked: Column) -> Column:
    """The different terms of a masked text."""
    return F.array_distinct(F.transform(F.regexp_extract_all(masked, F.lit(TERM), F.lit(0)), F.lower))


def term_spans(masked: Column, gone: Column, part: Column) -> Column:
    """array<struct<kind, start, end>>: every occurrence of the terms in ``gone`` and ``part``, of which gone counts first."""
    values, between = F.regexp_extract_all(masked, F.lit(TERM), F.lit(0)), F.split(masked, TERM, -1)
    steps = F.zip_with(F.slice(between, 1, F.size(values)), values, lambda b, v: F.struct(F.length(b).cast("long").alias("skip"), F.length(v).cast("long").alias("size"), F.lower(v).alias("term")))
    none = F.array().cast("array<struct<kind:string,start:long,end:long>>")

    def take(acc: Column, x: Column) -> Column:
        start = acc["at"] + x["skip"]
        kind = F.when(F.array_contains(gone, x["term"]), "gone").when(F.array_contains(part, x["term"]), "term")
        own = F.struct(kind.alias("kind"), start.alias("start"), (start + x["size"]).alias("end"))
        return F.struct((start + x["size"]).alias("at"), F.when(kind.isNotNull(), F.concat(acc["out"], F.array(own))).otherwise(acc["out"]).alias("out"))

    return F.aggregate(steps, F.struct(F.lit(0).cast("long").alias("at"), none.alias("out")), take, lambda acc: acc["out"])


def annotated(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", whole: bool = False) -> DataFrame:
    """id, h (hash of the text), base spans, their entities, and the masked text where there are any: everything that needs the patterns, in one scan.

    whole: with the rows themselves (row), so that the patterns need not run again.
    """
    own = [whole_row(docs)] if whole else []
    text = docs.select(*own, address(id_col, text_col).alias("at"), text_of(text_col).alias("t")).withColumn("base", base_spans(F.col("t")))
    plain = F.transform("base", lambda s: F.struct(s["kind"].alias("kind"), s["start"].alias("start"), s["end"].alias("end")))
    return text.select(*(["row"] if whole else []), "at.id", "at.h", plain.alias("base"), F.array_distinct(F.transform("base", _entity)).alias("entities"), F.when(F.size("base") > 0, _masked(F.col("t"))).alias("masked"))


def disclosing(noted: DataFrame, held: DataFrame, texts: DataFrame, support: int = SUPPORT) -> DataFrame:
    """entity, term, c_e, share: the pairs that disclose at least GENERALISE. held: h, entity; texts: h, t of every row."""
    n = noted.select("h").distinct().count()
    # c(e, t) is c(e) at most, so rarer entities have no pair
    entities = held.groupBy("entity").agg(F.count("*").alias("c_e")).filter((F.col("c_e") >= support) & (F.col("c_e") < n))
    kept = stage(clusters.join_counted(held, entities.withColumn("n", F.col("c_e")), "entity", n, "inner"), "pii-kept")
    words = noted.filter("masked is not null").groupBy("h").agg(F.first("masked").alias("masked")).select("h", _terms(F.col("masked")).alias("terms"))
    words = stage(words.join(kept.select("h").distinct(), "h", "left_semi"), "pii-words")
    met = kept.groupBy("h").agg(F.collect_list(F.struct("entity", "c_e")).alias("own")).join(words, "h")
    pairs = met.select(F.explode("own").alias("e"), "terms").select("e.entity", "e.c_e", F.explode("terms").alias("term"))
    joint = pairs.groupBy("entity", "term", "c_e").agg(F.count("*").alias("c_et")).filter(F.col("c_et") >= support)
    # texts with the term and any of these entities are a part of c(t), so the share is this bound at most: common words fall out here
    near = words.select(F.explode("terms").alias("term")).groupBy("term").agg(F.count("*").alias("c_near"))
    joint = joint.join(near, "term").filter(_share(n, F.col("c_near")) >= GENERALISE)
    joint = stage(joint.select("entity", "term", "c_et", "c_e"), "pii-joint")
    found = stage(joint.join(text_counts(noted, texts), "term").select("entity", "term", "c_e", _share(n, F.col("c_t")).alias("share")).filter(F.col("share") >= GENERALISE), "pii-pairs")
    unstage(kept, words, joint)
    return found


def text_counts(noted: DataFrame, texts: DataFrame) -> DataFrame:
    """term, c_t: the different texts that hold each term.

    Terms are counted in each task before they travel. The rows of a text that occurs once are counted as they come;
    those of the others are kept apart by the text's hash until each text has been counted once.
    """
    several = stage(noted.groupBy("h").agg(F.count("*").alias("n")).filter("n > 1").select("h", F.lit(True).alias("several")), "pii-several")
    small = several.count() <= BROADCAST_ROWS
    rows = texts.join(F.broadcast(several) if small else several, "h", "left")
    words = rows.select(F.when(F.col("several"), F.col("h")).alias("own"), F.explode(_terms(_masked(F.col("t")))).alias("term"))
    counted = words.groupBy("term", "own").agg(F.count("*").alias("n"))
    return counted.groupBy("term").agg(F.sum(F.when(F.col("own").isNull(), F.col("n")).otherwise(F.lit(1))).alias("c_t"))


def _share(texts: int, c_t: Column) -> Column:
    return F.log(F.col("c_et") * F.lit(float(texts)) / (F.col("c_e") * c_t)) / F.log(F.lit(float(texts)) / F.col("c_e"))


def disclosed(noted: DataFrame, texts: DataFrame, support: int = SUPPORT) -> DataFrame:
    """h, gone, part, n: the terms to remove and to generalise in the n documents of a text. noted: staged; texts: h, t."""
    held = stage(noted.select("h", F.explode("entities").alias("entity")).distinct(), "pii-held")
    pairs = disclosing(noted, held, texts, support)
    some = lambda wanted: F.collect_set(F.when(wanted, F.col("term")))
    sets = pairs.groupBy("entity").agg(some(F.col("share") >= REMOVE).alias("gone"), some(F.col("share") < REMOVE).alias("part"), F.first("c_e").alias("n"))
    met = clusters.join_counted(held, sets, "entity", noted.count(), "inner")
    flat = lambda c: F.array_distinct(F.flatten(F.collect_list(c))).alias(c)
    wanted = met.groupBy("h").agg(flat("gone"), flat("part"))
    copies = noted.filter("masked is not null").groupBy("h").agg(F.count("*").alias("n"))
    out = stage(wanted.join(copies, "h"), "pii-wanted")
    unstage(held, pairs)
    return out


def _joined(spans: Column) -> Column:
    return F.concat_ws(",", F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))))


def span_digests(docs: DataFrame, support: int = SUPPORT) -> DataFrame:
    noted = stage(annotated(docs), "pii-noted")
    wanted = disclosed(noted, docs.select(F.xxhash64(text_of("text")).alias("h"), text_of("text").alias("t")), support)
    met = clusters.join_counted(noted.select("id", "h", "base", "masked"), wanted, "h", noted.count())
    met = met.withColumn("more", F.when(F.col("gone").isNotNull(), term_spans(F.col("masked"), F.col("gone"), F.col("part"))))
    count = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")
    every = F.when(F.col("more").isNull(), F.col("base")).otherwise(F.concat("base", F.sort_array("more")))
    return met.select(F.col("id").alias("doc_id"), *(count(k) for k in KINDS), F.sha2(_joined(F.col("base")), 256).alias("base_sha256"), _joined(every).alias("spans"))


def rewritten(text: Column, spans: Column) -> Column:
    """The text with each span's tag in its place; of overlapping spans the one that starts first, and is longest, counts."""
    ordered = F.array_sort(spans, lambda a, b: F.when(a["start"] < b["start"], -1).when(a["start"] > b["start"], 1).when(a["end"] > b["end"], -1).when(a["end"] < b["end"], 1).otherwise(0))
    none = F.array().cast("array<struct<kind:string,start:long,end:long>>")
    free = F.aggregate(ordered, none, lambda acc, s: F.when((F.size(acc) == 0) | (F.element_at(acc, -1)["end"] <= s["start"]), F.concat(acc, F.array(s))).otherwise(acc))
    tag = F.create_map(*(F.lit(x) for kv in TAGS.items() for x in kv))

    def piece(s: Column, i: Column) -> Column:
        at = F.when(i == 0, F.lit(0).cast("long")).otherwise(F.get("_free", i - 1)["end"])
        return F.concat(F.substring(text, at.cast("int") + 1, (s["start"] - at).cast("int")), tag[s["kind"]])

    tail = F.substring(text, F.coalesce(F.get("_free", F.size("_free") - 1)["end"], F.lit(0).cast("long")).cast("int") + 1, F.length(text))
    return free, F.concat(F.array_join(F.transform("_free", piece), ""), tail)


def sanitise(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", support: int = SUPPORT) -> DataFrame:
    """``docs`` with personal data and disclosing terms replaced in the text."""
    noted = stage(annotated(docs, id_col, text_col, whole=True), "pii-noted")
    text = text_of(F.col("row").getField(text_col))
    wanted = disclosed(noted, noted.select("h", text.alias("t")), support)
    met = clusters.join_counted(noted.select("row", "h", "base", "masked"), wanted, "h", noted.count())
    more = F.when(F.col("gone").isNotNull(), term_spans(F.col("masked"), F.col("gone"), F.col("part")))
    met = met.select("row", text.alias("t"), "base", more.alias("more")).withColumn("every", F.when(F.col("more").isNull(), F.col("base")).otherwise(F.concat("base", "more")))
    free, clean = rewritten(F.col("t"), F.col("every"))
    met = met.withColumn("_free", free).withColumn("clean", F.when(F.size("_free") == 0, F.col("t")).otherwise(clean))
    return met.select(F.col("row").withField("`" + text_col + "`", F.col("clean")).alias("row")).select("row.*")
