"""Personal data by patterns and by information-theoretic disclosure (operator 1, native).

The base step finds emails, ip addresses, card numbers and phone numbers. Every distinct value
is a protected entity. The method then asks which other terms of a text give an entity away.
Over all documents, a term t discloses an entity e by PMI(t;e) / IC(e), that is by
log(p(e|t) / p(e)) / -log p(e): 0 where t says nothing of e, 1 where t is certain to come with e.
p(e|t) is estimated as n(t,e) / (n(t) + prior), so that one meeting is weaker evidence than many
and an entity of a single document still has an estimate. In a text that holds e, a term whose
disclosure reaches `generalise` is replaced by its class (a name, a number, a code of letters and
digits, or another term), and one that reaches `remove` is left out. Base spans always stay, and
a term that overlaps one adds no span, so a text without personal data is never changed.

A text that holds k entities and m terms has k * m pairs at most; those whose term is too common
to disclose the entity at any number of meetings are dropped inside the join. Equal texts are
counted together with their number before anything is joined, so large groups of copies cost one
text. All joins are by hash of both sides: nothing that grows with the corpus is broadcast. Only
DataFrame functions are used. Null text: empty, without spans. Null ids stay. Repeated rows each
get their result. Empty table: empty result. Extra columns pass through `sanitise` unchanged and
are ignored by `find`; names of their own that start with `_pii_` are reserved.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

from ._work import materialise, scratch

#: The base patterns. Beside the stated ones they hold what keeps a search linear
#: (possessive repeats, and starts at the head of a run or where the last match ended).
PATTERNS = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]+@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: A character that every match of the pattern holds.
_NEEDS = {"email": "@", "ip": ".", "phone": "+"}
KINDS = [*PATTERNS, "term"]
TERM = r"[\p{L}\p{N}]{4,}"
#: Documents without the entity that every term is presumed to have beside those counted.
PRIOR = 1.0
GENERALISE, REMOVE = 0.85, 0.95
#: Parts into which the documents of one text are dealt when spans are joined to them.
SALTS = 32
_SPAN = "struct<start:int,kind:int,stop:int,value:string,action:int>"


def _digits(x: Column) -> Column:
    return F.regexp_replace(x, "[^0-9]", "")


def _valid(kind: str, x: Column) -> Column:
    if kind == "email":
        return F.lit(True)
    if kind == "ip":
        part = lambda p: F.regexp_replace(p, "^0+", "")
        return F.forall(F.split(x, r"\."), lambda p: (F.length(part(p)) <= 3) & (F.coalesce(part(p).try_cast("int"), F.lit(0)) <= 255))
    n = F.length(_digits(x))
    return n.between(14, 19) & F.call_function("luhn_check", _digits(x)) if kind == "card" else n.between(10, 15)


def _located(kind: str, text: Column, found: Column) -> Column:
    """Spans of all matches, from the pieces of text between them."""
    no = KINDS.index(kind)
    pieces = F.split(text, PATTERNS[kind], -1)
    step = F.aggregate(
        F.arrays_zip(found.alias("m"), pieces.alias("p")),
        F.struct(F.lit(0).alias("at"), F.array().cast(f"array<{_SPAN}>").alias("spans")),
        lambda a, x: F.when(x["m"].isNull(), a).otherwise(
            F.struct(
                (a["at"] + F.length(x["p"]) + F.length(x["m"])).alias("at"),
                F.concat(a["spans"], F.array(F.struct((a["at"] + F.length(x["p"])).alias("start"), F.lit(no).alias("kind"), (a["at"] + F.length(x["p"]) + F.length(x["m"])).alias("stop"), x["m"].alias("value"), F.lit(0).alias("action")))).alias("spans"),
            )
        ),
    )["spans"]
    return F.when(F.size(found) > 0, F.filter(step, lambda s: _valid(kind, s["value"]))).otherwise(F.array().cast(f"array<{_SPAN}>"))


def base_spans(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """`docs` with `_pii_text` (nulls empty) and `_pii_base`, all base spans by start and kind."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    df = docs.withColumn("_pii_text", text)
    none = F.array().cast("array<string>")
    for kind, pattern in PATTERNS.items():
        hint = F.contains(F.col("_pii_text"), F.lit(_NEEDS[kind])) if kind in _NEEDS else F.lit(True)
        df = df.withColumn(f"_pii_{kind}", F.when(hint, F.regexp_extract_all("_pii_text", F.lit(pattern), F.lit(0))).otherwise(none))
    some = F.array_sort(F.concat(*[_located(kind, F.col("_pii_text"), F.col(f"_pii_{kind}")) for kind in PATTERNS]))
    any_match = sum((F.size(f"_pii_{kind}") for kind in PATTERNS), F.lit(0)) > 0
    df = df.withColumn("_pii_base", F.when(any_match, some).otherwise(F.array().cast(f"array<{_SPAN}>")))
    return df.drop(*[f"_pii_{kind}" for kind in PATTERNS])


def joined(spans: Column) -> Column:
    """kind:start:end of each span, comma-joined."""
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.concat_ws(",", F.transform(spans, lambda s: F.concat_ws(":", F.element_at(names, s["kind"] + 1), s["start"].cast("string"), s["stop"].cast("string"))))


def _terms(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit(TERM), F.lit(0))


def meetings(docs: DataFrame, holders: DataFrame, generalise: float = GENERALISE, prior: float = PRIOR, text_col: str = "text") -> DataFrame:
    """key, entity, term, copies, n_entity, n_term, n: every meeting of a term and an entity in a
    distinct text that may disclose at `generalise`. `holders` has key, text, copies and spans of
    each distinct text with base spans; the numbers count all of the n documents `docs`."""
    entities = holders.select("key", "copies", F.explode(F.array_distinct(F.transform("spans", lambda s: F.lower(s["value"])))).alias("entity"))
    sizes = entities.groupBy("entity").agg(F.sum("copies").alias("n_entity"))
    owned = entities.join(sizes.hint("merge"), "entity")
    total = float(max(1, docs.count()))
    # n_both <= n_entity, so p(e|t) can reach p(e) ** (1 - generalise) only up to this n_term
    most = lambda n: n / F.pow(n / F.lit(total), F.lit(1.0 - generalise)) - F.lit(prior)
    top = sizes.agg(F.max("n_entity")).first()[0] or 1
    rare = docs.select(F.explode(F.array_distinct(_terms(F.coalesce(F.col(text_col), F.lit(""))))).alias("term")).groupBy("term").agg(F.count(F.lit(1)).alias("n_term")).where(F.col("n_term") <= most(F.lit(float(top))))
    terms = holders.select("key", F.explode(F.array_distinct(_terms(F.col("text")))).alias("term")).join(rare.hint("merge"), "term").withColumnRenamed("key", "_key")
    met = owned.join(terms.hint("merge"), (F.col("key") == F.col("_key")) & (F.col("n_term") <= most(F.col("n_entity"))))
    return met.select("key", "entity", "term", "copies", "n_entity", "n_term", F.lit(total).alias("n"))


def disclosing_terms(met: DataFrame, generalise: float = GENERALISE, remove: float = REMOVE, prior: float = PRIOR) -> DataFrame:
    """entity, term, disclosure, action (1 generalise, 2 remove) of the pairs that reach a threshold."""
    both = met.groupBy("entity", "term", "n_entity", "n_term", "n").agg(F.sum("copies").alias("n_both"))
    known = F.log(F.col("n") / F.col("n_entity"))
    gain = F.log(F.col("n_both") / (F.col("n_term") + F.lit(prior))) + known
    scored = both.withColumn("disclosure", F.when(known > 0, gain / known).otherwise(F.lit(0.0)))
    return scored.where(F.col("disclosure") >= generalise).select("entity", "term", "disclosure", F.when(F.col("disclosure") >= remove, 2).otherwise(1).alias("action"))


def _class(term: Column) -> Column:
    """The class of a term, by the form that it has in the text."""
    return F.when(term.rlike(r"^\p{N}+$"), "NUMBER").when(term.rlike(r"\p{N}"), "CODE").when(term.rlike(r"^\p{Lu}"), "NAME").otherwise("TERM")


def term_spans(holders: DataFrame, met: DataFrame, disclosing: DataFrame) -> DataFrame:
    """key and `added`: the spans of each holder text's terms that disclose one of its entities."""
    pair = disclosing.select(F.col("entity").alias("_e"), F.col("term").alias("_t"), "action")
    flagged = met.select("key", "entity", "term").join(pair.hint("merge"), (F.col("entity") == F.col("_e")) & (F.col("term") == F.col("_t")))
    flags = flagged.groupBy("key", "term").agg(F.max("action").alias("action")).groupBy("key").agg(F.map_from_entries(F.collect_list(F.struct("term", "action"))).alias("flags"))
    texts = holders.join(flags.withColumnRenamed("key", "_key").hint("merge"), F.col("key") == F.col("_key"))
    # regexp_extract_all on the text itself: lower() may change its length
    zipped = F.arrays_zip(F.split("text", TERM, -1).alias("p"), F.regexp_extract_all("text", F.lit(TERM), F.lit(0)).alias("m"))

    def step(a, x):
        start = a["at"] + F.length(x["p"])
        stop = start + F.coalesce(F.length(x["m"]), F.lit(0))
        action = F.element_at("flags", F.lower(x["m"]))
        span = F.struct(start.alias("start"), F.lit(KINDS.index("term")).alias("kind"), stop.alias("stop"), _class(x["m"]).alias("value"), action.alias("action"))
        free = ~F.exists("spans", lambda s: (s["start"] < stop) & (s["stop"] > start))
        return F.struct(stop.alias("at"), F.when(action.isNotNull() & free, F.concat(a["spans"], F.array(span).cast(f"array<{_SPAN}>"))).otherwise(a["spans"]).alias("spans"))

    found = F.aggregate(zipped, F.struct(F.lit(0).alias("at"), F.array().cast(f"array<{_SPAN}>").alias("spans")), step)["spans"]
    return texts.select("key", found.alias("added"))


def _with_spans(docs: DataFrame, base: DataFrame, text_col: str, generalise: float = GENERALISE, remove: float = REMOVE, prior: float = PRIOR) -> DataFrame:
    """`base` (with `_pii_base` and `_pii_key`) and `_pii_spans`, base and added ones."""
    with scratch(docs.sparkSession):
        held = base.where(F.size("_pii_base") > 0)
        holders = materialise(held.groupBy(F.col("_pii_key").alias("key")).agg(F.count(F.lit(1)).alias("copies"), F.first("_pii_text").alias("text"), F.first("_pii_base").alias("spans")), "holders")
        met = materialise(meetings(docs, holders, generalise, prior, text_col), "meetings")
        added = materialise(term_spans(holders, met, disclosing_terms(met, generalise, remove, prior)), "terms", lasting=True)
    salted = added.select(F.col("key").alias("_pii_k"), F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("_pii_s"), F.col("added").alias("_pii_added"))
    dealt = base.withColumn("_pii_salt", F.pmod(F.xxhash64(F.monotonically_increasing_id()), F.lit(SALTS)).cast("int"))
    both = dealt.join(salted.hint("merge"), (F.col("_pii_key") == F.col("_pii_k")) & (F.col("_pii_salt") == F.col("_pii_s")), "left")
    return both.withColumn("_pii_spans", F.array_sort(F.concat("_pii_base", F.coalesce("_pii_added", F.array().cast(f"array<{_SPAN}>")))))


def _keyed(base: DataFrame) -> DataFrame:
    """A text with base spans is known by its digest; the others meet nothing, and are spread."""
    return base.withColumn("_pii_key", F.when(F.size("_pii_base") > 0, F.sha2("_pii_text", 256)).otherwise(F.concat(F.lit("-"), F.monotonically_increasing_id().cast("string"))))


def find(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans, n_term, and n_spans, the number
    of all of them."""
    base = _keyed(base_spans(docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("_pii_source")), "_pii_source"))
    base = materialise(base.select("doc_id", "_pii_base", "_pii_key", F.when(F.size("_pii_base") > 0, F.col("_pii_text")).alias("_pii_text")), "base")
    found = _with_spans(docs, base, text_col, **options)
    count = lambda k: F.size(F.filter("_pii_spans", lambda s: s["kind"] == KINDS.index(k))).cast("long").alias(f"n_{k}")
    return found.select("doc_id", *[count(k) for k in PATTERNS], F.sha2(joined(F.col("_pii_base")), 256).alias("base_sha256"), joined(F.col("_pii_spans")).alias("spans"), count("term"), F.size("_pii_spans").cast("long").alias("n_spans"))


def sanitised(text: Column, spans: Column) -> Column:
    """The text with class names for base values and generalised terms, and without removed terms."""
    names = F.array(*[F.lit(f"[{k.upper()}]") for k in KINDS])
    out = F.aggregate(
        spans,
        F.struct(F.lit(0).alias("at"), F.lit("").alias("out")),
        lambda a, s: F.when(s["start"] < a["at"], F.struct(F.greatest(a["at"], s["stop"]).alias("at"), a["out"].alias("out"))).otherwise(
            F.struct(s["stop"].alias("at"), F.concat(a["out"], F.substring(text, a["at"] + 1, s["start"] - a["at"]), F.when(s["action"] == 2, F.lit("")).when(s["kind"] == KINDS.index("term"), F.concat(F.lit("["), s["value"], F.lit("]"))).otherwise(F.element_at(names, s["kind"] + 1))).alias("out"))
        ),
        lambda a: F.concat(a["out"], F.substring(text, a["at"] + 1, F.length(text))),
    )
    return F.when(F.size(spans) > 0, out).otherwise(text)


def sanitise(docs: DataFrame, text_col: str = "text", **options) -> DataFrame:
    """All rows and columns of `docs`, with sanitised texts (null texts stay null)."""
    names = docs.columns
    base = _keyed(base_spans(docs, text_col))
    found = _with_spans(docs, base, text_col, **options)
    new = F.when(F.col(text_col).isNull(), F.lit(None).cast("string")).otherwise(sanitised(F.col("_pii_text"), F.col("_pii_spans")))
    return found.withColumn(text_col, new).select(*names)
