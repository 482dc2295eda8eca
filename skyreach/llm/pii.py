r"""Personal data: base patterns plus information-theoretic sanitisation.

Base spans (email, ip, card, phone) come from patterns with checks. Every distinct base value is a protected entity e.
The corpus is read as word slots: n(t) slots hold term t, n(e) slots lie in texts that hold e, n(t,e) of these hold t, out of
N slots. The pointwise mutual information of t and e, relative to the information content of e,

    disclosure = log(n(t,e) * N / (n(t) * n(e))) / log(N / n(e)),

is 1 when t occurs nowhere but in texts with e. A term of at least `min_support` such slots is generalised wherever it
stands, also in rows without base spans, when its disclosure of some entity reaches `generalise_at`, and removed when it
reaches `remove_at`. All counts cover all rows and whole texts. Native: built-in functions only.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from skyreach.llm.common import bounded, replaced, row_key, settle, spans_of

# Patterns of the base kinds. They match what the plain forms match; possessive quantifiers and the
# conditions on where a match starts only keep the time linear.
PATTERNS = {
    "email": r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++(?:\.[0-9]++)(?:\.[0-9]++)(?:\.[0-9]++)",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: Cheap conditions without which a pattern cannot match.
NEEDS = {"email": "@", "ip": ".", "card": None, "phone": "+"}
TERM = r"(?<![\p{L}\p{N}])\p{L}{3,}+(?![\p{L}\p{N}])"
SPAN_TYPE = "array<struct<start:bigint,stop:bigint,value:string>>"


def _digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def _luhn(digits: Column) -> Column:
    """Luhn's check of a digit string."""
    each = F.split(F.reverse(digits), "")
    summed = F.aggregate(
        F.transform(each, lambda d, i: F.when(i % 2 == 0, d.cast("int")).otherwise(d.cast("int") * 2 - F.when(d.cast("int") > 4, 9).otherwise(0))),
        F.lit(0),
        lambda a, x: a + F.coalesce(x, F.lit(0)),
    )
    return summed % 10 == 0


def _valid(kind: str, value: Column) -> Column:
    digits = _digits(value)
    if kind == "ip":
        return F.forall(F.split(value, r"\."), lambda p: F.coalesce(F.regexp_replace(p, "^0+(?=.)", "").cast("int") <= 255, F.lit(False)) & (F.length(F.regexp_replace(p, "^0+(?=.)", "")) <= 3))
    if kind == "card":
        return F.when(F.length(digits).between(16, 19), _luhn(digits)).otherwise(False)
    if kind == "phone":
        return F.length(digits).between(8, 15)
    return F.lit(True)


def matches(kind: str, text: Column, checked: bool = True) -> Column:
    """Spans of one kind, code points, stop exclusive; matches that fail the check are dropped without a retry."""
    spans = spans_of(text, PATTERNS[kind])
    may = F.contains(text, F.lit(NEEDS[kind])) if NEEDS[kind] else F.lit(True)
    if kind != "email":
        may = may & text.rlike("[0-9]")
    out = F.when(may, spans).otherwise(F.array().cast(SPAN_TYPE))
    return F.filter(out, lambda s: _valid(kind, s["value"])) if checked else out


def base_spans(docs: DataFrame, text: str) -> DataFrame:
    """docs with one array column per kind: s_email, s_ip, s_card, s_phone."""
    return docs.withColumns({f"s_{kind}": matches(kind, F.col(text)) for kind in PATTERNS})


def _masked(text: Column, spans: Column) -> Column:
    """The text, as long as it is, with digits for all that spans cover: no term stands there, nor reaches into it."""
    return replaced(text, spans, lambda x, before: F.repeat(F.lit("0"), F.greatest(F.lit(0), x["stop"] - F.greatest(before, x["start"])).cast("int")))


def _terms(text: Column) -> Column:
    return F.transform(F.regexp_extract_all(text, F.lit(TERM), F.lit(0)), F.lower)


def _marks(masked: Column, told: Column, remove_at: float) -> Column:
    """Where the terms of the map `told` (term to disclosure) stand in a masked text."""
    none = F.array().cast("array<struct<start:bigint,stop:bigint,value:string,level:string>>")
    own = F.filter(spans_of(masked, TERM), lambda x: F.try_element_at(told, F.lower(x["value"])).isNotNull())
    mark = lambda x: F.struct(
        x["start"].alias("start"), x["stop"].alias("stop"), F.lower(x["value"]).alias("value"),
        F.when(F.try_element_at(told, F.lower(x["value"])) >= remove_at, "remove").otherwise("generalise").alias("level"),
    )
    return F.when(told.isNull(), none).otherwise(F.transform(own, mark))


def find_pii(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", min_support: int = 2, generalise_at: float = 0.9, remove_at: float = 0.98, keep: Column | None = None) -> DataFrame:
    """docs' rows as (doc_id, text, s_email, s_ip, s_card, s_phone, terms, kept), one per input row.

    kept is the column `keep`, passed through (null if none): a struct of it takes other columns along under any names.

    terms: array<struct<start,stop,value,level>>, level 'generalise' or 'remove', sorted, never overlapping a base span.
    A null text is empty; a null id stays null. Repeated rows give repeated rows, and count as often in the statistics.
    Empty tables give no rows. Other columns are ignored, whatever their names. Very long texts are taken whole, in
    about linear time. Of matches that overlap within a kind the leftmost counts; spans of different kinds may overlap.
    """
    base = base_spans(docs.select(F.col(doc_id).alias("doc_id"), F.coalesce(F.col(text), F.lit("")).alias("text"), (F.lit(None) if keep is None else keep).alias("kept")), "text")
    base = base.withColumn("row_key", row_key("doc_id", "text"))
    every = F.concat(*[F.col(f"s_{kind}") for kind in PATTERNS])
    named = F.concat(*[F.transform(f"s_{kind}", _entity(kind)) for kind in PATTERNS])
    own = base.where(F.size(every) > 0).select("row_key", _masked(F.col("text"), every).alias("text"), F.array_distinct(F.transform(named, lambda e: e["entity"])).alias("entities"))
    own = settle(own)
    # Entities of the same rows have the same counts: they are counted as one group, so a long list of them costs as one.
    where = own.select("row_key", F.explode("entities").alias("entity"))
    alike = where.groupBy("entity").agg(F.xxhash64(F.count("*"), F.sum(F.xxhash64("row_key").cast("decimal(38,0)")), F.sum(F.xxhash64("row_key", F.lit(1)).cast("decimal(38,0)"))).alias("group"))
    groups = settle(where.join(alike, "entity").select("row_key", "group").distinct())
    near = own.select("row_key", "text").join(bounded(groups), "row_key").select("group", F.explode(_terms(F.col("text"))).alias("term"))

    pairs = settle(near.groupBy("group", "term").agg(F.count("*").alias("n_te")))
    sizes = pairs.groupBy("group").agg(F.sum("n_te").alias("n_e"))
    pairs = settle(pairs.where(F.col("n_te") >= min_support).join(sizes, "group"))
    wanted = settle(pairs.select("term").distinct())
    words = docs.select(F.explode(F.split(F.lower(F.col(text)), r"[^\p{L}]+")).alias("term")).where(F.length("term") >= 3)
    counted = _counts(words, wanted)
    n = F.broadcast(counted.where(F.col("term").isNull()).select(F.col("n_t").alias("n_all")))
    # A term may stand beside a third of all entities, so its count is broadcast where the counts are few enough.
    scored = pairs.join(bounded(counted.where(F.col("term").isNotNull())), "term").crossJoin(n)
    share = F.log(F.col("n_te") * F.col("n_all") / (F.greatest("n_t", "n_te") * F.col("n_e"))) / F.log(F.greatest(F.col("n_all") / F.col("n_e"), F.lit(1.0 + 1e-9)))
    told = settle(scored.select("term", share.alias("d")).where(F.col("d") >= generalise_at).groupBy("term").agg(F.max("d").alias("d")))
    used = base.select("row_key", F.explode(F.array_distinct(_terms(F.col("text")))).alias("term")).join(bounded(told), "term")
    used = settle(used.groupBy("row_key").agg(F.map_from_entries(F.collect_set(F.struct("term", "d"))).alias("told")).withColumnRenamed("row_key", "m_key"))
    out = base.join(bounded(used), F.col("row_key") == F.col("m_key"), "left")
    return out.select("doc_id", "text", *[f"s_{kind}" for kind in PATTERNS], _marks(_masked(F.col("text"), every), F.col("told"), remove_at).alias("terms"), "kept")


def _entity(kind: str):
    """A span with the normalised entity that it names."""

    def name(s: Column) -> Column:
        value = F.lower(s["value"]) if kind == "email" else _digits(s["value"]) if kind != "ip" else s["value"]
        return F.struct(s["start"].alias("start"), s["stop"].alias("stop"), F.concat(F.lit(kind + ":"), value).alias("entity"))

    return name


def _counts(words: DataFrame, wanted: DataFrame) -> DataFrame:
    """How often each wanted term occurs, and in a row with a null term the number of all word slots.

    Unwanted terms are put together before anything is shuffled where the wanted ones are few enough to broadcast.
    """
    few = bounded(wanted.withColumnRenamed("term", "known"))
    tagged = words.join(few, F.col("term") == F.col("known"), "left").select("known")
    part = settle(tagged.groupBy("known").agg(F.count("*").alias("n")))
    return part.where(F.col("known").isNotNull()).select(F.col("known").alias("term"), F.col("n").alias("n_t")).unionByName(part.agg(F.sum("n").alias("n_t")).select(F.lit(None).cast("string").alias("term"), "n_t"))


#: What stands in a sanitised text for each kind.
LABELS = {"email": "[EMAIL]", "ip": "[IP]", "card": "[CARD]", "phone": "[PHONE]", "remove": "[REMOVED]", "generalise": "[WORD]"}


def sanitised(text: Column, found: dict[str, Column], terms: Column) -> Column:
    """The text with every span replaced by its label; of overlapping spans the first gives the label, all are covered."""
    spans = F.array_sort(F.concat(
        *[F.transform(spans, _label(LABELS[kind])) for kind, spans in found.items()],
        F.transform(terms, lambda s: F.struct(s["start"].alias("start"), s["stop"].alias("stop"), F.when(s["level"] == "remove", LABELS["remove"]).otherwise(LABELS["generalise"]).alias("label"))),
    ))
    return replaced(text, spans, lambda x, before: F.when(x["start"] >= before, x["label"]).otherwise(""))


def _label(label: str):
    return lambda s: F.struct(s["start"].alias("start"), s["stop"].alias("stop"), F.lit(label).alias("label"))
