"""PII (operator 2): detection and information-theoretic sanitisation, in SQL functions only.

Base spans of four kinds come from fixed patterns. The entities of a document are the values
of its base spans; its terms are the runs of letters, marks and numbers outside of them, of any
length, in lower case. A term tells about an entity as much as their pointwise mutual
information over the corpus,

    PMI(t; e) = log2(n_te * N / (n_t * n_e)),

where n_te, n_t and n_e count documents that hold both, the term, and the entity, and N all
documents. The whole information of the entity is log2(N / n_e). A term that gives away at
least ``remove`` of it is removed; one that gives away at least ``generalise`` is replaced by
a general word, both wherever it stands in a document that holds the entity. Rare entities
have no floor: what occurs only beside a value that occurs once gives it away. Copies are
documents as others are. Base spans are always replaced by their kind.

Credentials that a text sets (``SECRET``) are spans of their own, besides the base and the terms.

Pairs are formed only where n_te at its greatest, min(n_t, n_e), would reach ``generalise``;
that loses no pair, and spares those of common words.

Null and empty texts have no span. Rows are kept apart even where they repeat a ``doc_id``,
which may be null. An empty table gives an empty result. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import doc_table, staged

#: Fixed values of the contract: kinds in order. Each pattern takes the same leftmost spans
#: as the plain one, but starts at the first character of a run only and never backtracks.
KINDS = ("email", "ip", "card", "phone")
PATTERNS = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"(?:\G|(?<![0-9]))[0-9](?:[\x20-]?[0-9]){12,}+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
TERM = r"[\p{L}\p{M}\p{N}]++"
#: A credential that is set in a text: a name for one, a sign of assignment, and 16 or more letters and digits.
SECRET = r"(?i)\b(?:api[_-]?key|access[_-]?key|private[_-]?key|token|secret|passw(?:or)?d|pwd)\b[\x22\x27]?[\x20\t]*[:=][\x20\t]*[\x22\x27]?[A-Za-z0-9+/_=-]{16,}+"
GENERALISE, REMOVE = 0.75, 0.95
SPAN = "array<struct<s:int,e:int,v:string>>"


def spans_of(text: Column, pattern: str) -> Column:
    """All matches of ``pattern`` as (s, e, v), in code points; the pieces between them give the places."""
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    gaps = F.slice(F.split(text, pattern, -1), 1, F.size(found))
    begun = F.struct(F.lit(0).alias("at"), F.array().cast(SPAN).alias("got"))

    def step(acc: Column, x: Column) -> Column:
        s = acc["at"] + x["gap"]
        e = s + F.char_length(x["v"])
        return F.struct(e.alias("at"), F.concat(acc["got"], F.array(F.struct(s.alias("s"), e.alias("e"), x["v"].alias("v")))).alias("got"))

    steps = F.zip_with(found, gaps, lambda v, g: F.struct(v.alias("v"), F.char_length(g).alias("gap")))
    return F.when(F.size(found) > 0, F.aggregate(steps, begun, step, lambda acc: acc["got"])).otherwise(F.array().cast(SPAN))


def digits(v: Column) -> Column:
    return F.regexp_replace(v, "[^0-9]", "")


def luhn(d: Column) -> Column:
    """Whether a string of digits passes the Luhn test."""

    def add(total: Column, i: Column) -> Column:
        x = F.substring(d, F.length(d) - i + 1, F.lit(1)).cast("int")
        twice = x * 2
        return total + F.when(i % 2 == 0, F.when(twice > 9, twice - 9).otherwise(twice)).otherwise(x)

    return F.aggregate(F.sequence(F.lit(1), F.length(d)), F.lit(0), add) % 10 == 0


def passes(kind: str, v: Column) -> Column:
    if kind == "ip":
        return F.forall(F.split(v, r"\."), lambda q: (F.length(F.regexp_replace(q, "^0+", "")) <= 3) & (F.coalesce(F.regexp_replace(q, "^0+(?=.)", "").try_cast("int"), F.lit(999)) <= 255))
    if kind == "card":
        return F.length(digits(v)).between(13, 19) & luhn(digits(v))
    if kind == "phone":
        return F.length(digits(v)).between(9, 15)
    return F.lit(True)


def _passing(kind: str):
    return lambda x: passes(kind, x["v"])


def base_spans(text: Column) -> dict[str, Column]:
    return {k: F.filter(spans_of(text, PATTERNS[k]), _passing(k)) for k in KINDS}


def listed(spans: Column) -> Column:
    """kind:start:end of each span, comma-joined."""
    return F.concat_ws(",", F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["s"].cast("string"), x["e"].cast("string"))))


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of a value that is computed once."""
    return F.transform(F.array(value), body)[0]


def word_spans(text: Column) -> Column:
    """``spans_of`` for the many terms of a text: by stretches of about the root of their number, as appending copies."""
    found = F.regexp_extract_all(text, F.lit(TERM), F.lit(0))
    steps = F.zip_with(found, F.slice(F.split(text, TERM, -1), 1, F.size(found)), lambda v, g: F.struct(v.alias("v"), F.char_length(g).alias("gap"), (F.char_length(g) + F.char_length(v)).alias("n")))

    def placed(at: Column, part: Column) -> Column:
        def step(acc: Column, x: Column) -> Column:
            e = acc["at"] + x["n"]
            return F.struct(e.alias("at"), F.concat(acc["got"], F.array(F.struct((acc["at"] + x["gap"]).alias("s"), e.alias("e"), x["v"].alias("v")))).alias("got"))

        return F.aggregate(part, F.struct(at.alias("at"), F.array().cast(SPAN).alias("got")), step, lambda acc: acc["got"])

    def in_stretches(words: Column) -> Column:
        wide = F.ceil(F.sqrt(F.size(words))).cast("int")
        parts = F.transform(F.sequence(F.lit(1), F.size(words), wide), lambda i: F.slice(words, i, wide))
        return let(parts, starting)

    def starting(parts: Column) -> Column:
        def add(acc: Column, part: Column) -> Column:
            return F.concat(acc, F.array(F.element_at(acc, -1) + F.aggregate(part, F.lit(0), lambda n, x: n + x["n"])))

        begun = F.aggregate(parts, F.array(F.lit(0)), add)
        return F.flatten(F.zip_with(F.slice(begun, 1, F.size(parts)), parts, placed))

    return let(steps, lambda words: F.when(F.size(words) > 0, in_stretches(words)).otherwise(F.array().cast(SPAN)))


def masked(text: Column, base: Column) -> Column:
    """The text with as many blanks in place of every base span."""

    def step(acc: Column, x: Column) -> Column:
        s, e = F.greatest(x["s"], acc["at"]), F.greatest(x["e"], acc["at"])
        return F.struct(e.alias("at"), F.concat(acc["out"], F.substring(text, acc["at"] + 1, s - acc["at"]), F.repeat(F.lit(" "), e - s)).alias("out"))

    by_place = F.array_sort(F.transform(base, lambda x: F.struct(x["s"].alias("s"), x["e"].alias("e"))))
    whole = F.aggregate(by_place, F.struct(F.lit(0).alias("at"), F.lit("").alias("out")), step, lambda acc: F.concat(acc["out"], F.substring(text, acc["at"] + 1, F.char_length(text))))
    return F.when(F.size(base) > 0, whole).otherwise(text)


def with_terms(rows: DataFrame) -> DataFrame:
    """Adds ``base``: spans with kind, place and value, by kind and start; ``secrets``: as these; ``terms``:
    distinct terms; and where there are base spans ``words``: every term with its place."""
    rows = rows.withColumns({f"_{k}": c for k, c in base_spans(F.col("text")).items()})

    def of(kind: str):
        return lambda x: F.struct(F.lit(kind).alias("kind"), x["s"].alias("s"), x["e"].alias("e"), x["v"].alias("v"))

    rows = rows.withColumn("base", F.concat(*[F.transform(F.col(f"_{k}"), of(k)) for k in KINDS])).drop(*[f"_{k}" for k in KINDS])
    rows = rows.withColumn("secrets", F.transform(spans_of(F.col("text"), SECRET), of("secret")))
    rows = rows.withColumn("_open", masked(F.col("text"), F.col("base")))
    found = F.array_distinct(F.regexp_extract_all(F.col("_open"), F.lit(TERM), F.lit(0)))
    words = F.when(F.size("base") > 0, word_spans(F.col("_open"))).otherwise(F.array().cast(SPAN))
    return rows.withColumns({"terms": F.array_distinct(F.transform(found, F.lower)), "words": words}).drop("_open", "text")


def share_of(n_te: Column, n_t: Column, n_e: Column, total: Column) -> Column:
    """What part of an entity's information a term gives away."""
    return F.log2(n_te * total / (n_t * n_e)) / F.log2(F.greatest(total / n_e, F.lit(1.0000001)))


def entity_pairs(found: DataFrame, generalise: float = GENERALISE) -> DataFrame:
    """(_row, entity, term, n_e, n_t, N): pairs of each document that can reach ``generalise``."""
    spread = found.select(F.explode("terms").alias("term")).groupBy("term").agg(F.count(F.lit(1)).alias("n_t"))
    holds = found.where(F.size("base") > 0)
    entities = holds.select("_row", F.explode(F.array_distinct(F.transform("base", lambda x: F.concat_ws(":", x["kind"], F.lower(x["v"]))))).alias("entity"))
    sizes = entities.groupBy("entity").agg(F.count(F.lit(1)).alias("n_e"))
    theirs = entities.join(sizes, "entity").groupBy("_row").agg(F.collect_list(F.struct("entity", "n_e")).alias("es"))
    own = holds.select("_row", F.explode("terms").alias("term")).join(spread, "term").groupBy("_row").agg(F.collect_list(F.struct("term", "n_t")).alias("ts"))
    total = found.agg(F.count(F.lit(1)).alias("N"))
    rows = theirs.join(own, "_row").crossJoin(F.broadcast(total))  # one row

    def of(e: Column) -> Column:
        able = F.filter("ts", lambda t: share_of(F.least(t["n_t"], e["n_e"]), t["n_t"], e["n_e"], F.col("N")) >= generalise - 1e-9)
        return F.transform(able, lambda t: F.struct(e["entity"].alias("entity"), t["term"].alias("term"), e["n_e"].alias("n_e"), t["n_t"].alias("n_t")))

    return rows.select("_row", "N", F.explode("es").alias("e"), "ts").select("_row", "N", F.explode(of(F.col("e"))).alias("p")).select("_row", "p.*", "N")


def disclosing(pairs: DataFrame, generalise: float = GENERALISE, remove: float = REMOVE) -> DataFrame:
    """(entity, term, share, action): terms that give away too much of an entity."""
    counted = pairs.groupBy("entity", "term").agg(F.count(F.lit(1)).alias("n_te"), F.first("n_t").alias("n_t"), F.first("n_e").alias("n_e"), F.first("N").alias("N"))
    action = F.when(F.col("share") >= remove, "removed").otherwise("generalised")
    return counted.withColumn("share", share_of(*map(F.col, ("n_te", "n_t", "n_e", "N")))).where(F.col("share") >= generalise).select("entity", "term", "share", action.alias("action"))


def numbered(docs: DataFrame) -> DataFrame:
    """(_row, doc_id, text): rows with a number each, staged, so that every later look sees the same numbers."""
    return staged(doc_table(docs).withColumn("_row", F.monotonically_increasing_id()), "rows")


def detect(rows: DataFrame, generalise: float = GENERALISE, remove: float = REMOVE) -> DataFrame:
    """(_row, doc_id, base, secrets, told): base spans, credentials and disclosing terms of every row of (_row, doc_id, text).

    What is found is staged together with the numbers of its rows.
    """
    found = staged(with_terms(rows), "spans")
    pairs = staged(entity_pairs(found, generalise), "pairs")
    flagged = disclosing(pairs, generalise, remove)
    # "removed" comes after "generalised" and holds where entities differ
    marked = pairs.join(flagged, ["entity", "term"]).groupBy("_row", "term").agg(F.max("action").alias("action"))
    words = found.where(F.size("base") > 0).select("_row", F.explode("words").alias("x")).select("_row", F.lower("x.v").alias("term"), "x.s", "x.e")
    spans = F.collect_list(F.struct(F.col("s"), F.col("e"), F.concat(F.lit("term_"), F.col("action")).alias("kind")))
    told = words.join(marked, ["_row", "term"]).groupBy("_row").agg(F.transform(F.sort_array(spans), lambda x: F.struct(x["kind"].alias("kind"), x["s"].alias("s"), x["e"].alias("e"))).alias("told"))
    empty = F.array().cast("array<struct<kind:string,s:int,e:int>>")
    return found.join(told, "_row", "left").select("_row", "doc_id", "base", "secrets", F.coalesce("told", empty).alias("told"))


def _of_kind(kind: str):
    return lambda x: x["kind"] == kind


def digest(docs: DataFrame, **thresholds) -> DataFrame:
    """(doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans, n_terms, n_secret, n_found); ``n_found`` counts all but terms."""
    found = detect(doc_table(docs).withColumn("_row", F.monotonically_increasing_id()), **thresholds)
    counts = [F.size(F.filter("base", _of_kind(k))).cast("long").alias(f"n_{k}") for k in KINDS]

    def plain(spans: str) -> Column:
        return F.transform(spans, lambda x: F.struct(x["kind"].alias("kind"), x["s"].alias("s"), x["e"].alias("e")))

    every = listed(F.concat(plain("base"), plain("secrets"), F.col("told")))
    more = [F.size("told").cast("long").alias("n_terms"), F.size("secrets").cast("long").alias("n_secret"), (F.size("base") + F.size("secrets")).cast("long").alias("n_found")]
    return found.select("doc_id", *counts, F.sha2(listed(plain("base")).cast("binary"), 256).alias("base_sha256"), every.alias("spans"), *more)


def general_word(term: Column) -> Column:
    """What stands for a term that is generalised: its kind."""
    return (
        F.when(term.rlike(r"^\p{N}+$"), "<NUMBER>")
        .when(term.rlike(r"\p{N}"), "<CODE>")
        .when(term.rlike(r"^\p{Lu}"), "<NAME>")
        .otherwise("<WORD>")
    )


def sanitise(docs: DataFrame, **thresholds) -> DataFrame:
    """(doc_id, text): whole texts with base spans replaced by their kind and telling terms removed or generalised.

    Of spans that overlap, the one that starts first holds. Rows are numbered once, so that
    spans meet the text that they were found in however the plan is run.
    """
    texts = numbered(docs)
    found = detect(texts, **thresholds).join(texts.select("_row", F.col("text").alias("_t")), "_row")

    def of(x: Column) -> Column:
        return general_word(F.substring(F.col("_t"), x["s"] + 1, x["e"] - x["s"]))

    put = F.concat(
        F.transform(F.concat("base", "secrets"), lambda x: F.struct(x["s"].alias("s"), x["e"].alias("e"), F.concat(F.lit("<"), F.upper(x["kind"]), F.lit(">")).alias("put"))),
        F.transform("told", lambda x: F.struct(x["s"].alias("s"), x["e"].alias("e"), F.when(x["kind"] == "term_removed", "").otherwise(of(x)).alias("put"))),
    )
    joined = found.select("doc_id", F.col("_t").alias("text"), F.sort_array(put).alias("spans"))

    def step(acc: Column, x: Column) -> Column:
        gap = F.substring(F.col("text"), acc["at"] + 1, x["s"] - acc["at"])
        new = F.struct(x["e"].alias("at"), F.concat(acc["out"], gap, x["put"]).alias("out"))
        return F.when(x["s"] >= acc["at"], new).otherwise(acc)

    done = F.aggregate("spans", F.struct(F.lit(0).alias("at"), F.lit("").alias("out")), step, lambda acc: F.concat(acc["out"], F.substring(F.col("text"), acc["at"] + 1, F.char_length("text"))))
    return joined.select("doc_id", F.when(F.size("spans") > 0, done).otherwise(F.col("text")).alias("text"))
