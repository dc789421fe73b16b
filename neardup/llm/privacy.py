"""Information-theoretic sanitisation of personal data, in DataFrame functions only.

Base spans come from four patterns. Every base value that occurs is a protected entity. For
an entity e and a term t, over distinct texts,

    PMI(e; t) = log2(p(e | t) / p(e)),    IC(e) = -log2 p(e),

so t discloses e up to IC(e) - PMI(e; t) = -log2 p(e | t) bits. A term of the texts of some e
that leaves at most ``GENERALISE_BITS`` bits is generalised, at most ``REMOVE_BITS`` bits
removed, wherever it stands outside of base spans. Terms are lower-cased runs of letters;
they and the entities of a whole text occur together. One text is enough: an entity that
stands nowhere else is disclosed by every term that stands in no other text.

Texts are identified by a 128-bit hash, so copies count once, and ids may be null or repeat.
Statistics cover all rows. Only entities of two texts or more are paired with terms; any
other one adds a count of one to all terms of its text. Texts without an entity send one count
a term and task, with the least and greatest hashes of the texts behind it, which tell whether
one text alone holds it. Terms of several such texts that may still disclose are looked up in
them, by a broadcast if they are at most ``BROADCAST_TERMS``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from neardup.llm.rows import carried
from neardup.plans.scratch import Scratch

KINDS = ("email", "ip", "card", "phone")
GENERALISE_BITS = 1.0
REMOVE_BITS = 0.15
BROADCAST_TERMS = 100_000
FILTER_SLOTS = 1 << 18  # parts of the hash space that spare texts without spans a shuffle

# Java forms of the four patterns. Possessive loops take what the greedy ones would, without
# recursion; the look-behind (or the end of the last match) skips starts inside a run, which
# can't match when the run's first position doesn't.
_PATTERNS = {
    "email": r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:(?<![0-9])|\G)[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
_HINT = {"email": r"@", "ip": r"[0-9]\.[0-9]", "card": r"[0-9]", "phone": r"\+[0-9]"}
_TERM = r"\p{L}++"
_SPAN = "array<struct<kind:string,start:int,end:int,value:string>>"


def _digits(m: Column) -> Column:
    return F.regexp_replace(m, "[^0-9]", "")


def _luhn(m: Column) -> Column:
    each = F.transform(F.split(F.reverse(_digits(m)), ""), lambda c, i: (F.coalesce(F.try_to_number(c, F.lit("9")).cast("int"), F.lit(0)) * (1 + i % 2)))
    return F.aggregate(each, F.lit(0), lambda a, x: a + F.when(x > 9, x - 9).otherwise(x)) % 10 == 0


def _octets(m: Column) -> Column:
    short = F.transform(F.split(m, r"\."), lambda p: F.regexp_replace(p, "^0+(?=.)", ""))
    return F.forall(short, lambda p: (F.length(p) < 3) | ((F.length(p) == 3) & (p <= "255")))


def _fine(kind: str, m: Column) -> Column:
    if kind == "ip":
        return _octets(m)
    n = F.length(_digits(m))
    if kind == "card":
        return (n >= 16) & (n <= 19) & _luhn(m)
    if kind == "phone":
        return (n >= 8) & (n <= 15)
    return F.lit(True)


def _pieces(text: str, pattern: str) -> Column:
    """Each match with the length of the gap before it; patterns run once, outside of lambdas."""
    return F.filter(
        F.zip_with(F.split(text, pattern, -1), F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), lambda g, m: F.struct(F.length(g).alias("gap"), m.alias("m"))),
        lambda x: x["m"].isNotNull(),
    )


def _located(pieces: Column, kind: str, keep) -> Column:
    """Spans in code points of the pieces that ``keep`` accepts."""
    none = F.expr(f"cast(array() as {_SPAN})")
    step = lambda acc, x: F.struct(
        (acc["at"] + x["gap"] + F.length(x["m"])).alias("at"),
        F.when(
            keep(x["m"]),
            F.concat(acc["out"], F.array(F.struct(F.lit(kind).alias("kind"), (acc["at"] + x["gap"]).alias("start"), (acc["at"] + x["gap"] + F.length(x["m"])).alias("end"), x["m"].alias("value")))),
        ).otherwise(acc["out"]).alias("out"),
    )
    return F.aggregate(pieces, F.struct(F.lit(0).alias("at"), none.alias("out")), step, lambda acc: acc["out"])


def base_spans(text: str) -> Column:
    """All base spans of a text column, by kind as listed, then by start."""
    none = F.expr(f"cast(array() as {_SPAN})")
    found = [F.when(F.col(text).rlike(_HINT[k]), _located(_pieces(text, _PATTERNS[k]), k, lambda m, k=k: _fine(k, m))).otherwise(none) for k in KINDS]
    return F.concat(*found)


def _has_entity(text: str) -> Column:
    return F.size(base_spans(text)) > 0


def joined(spans: Column) -> Column:
    """kind:start:end, comma-joined."""
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")


def _terms(text: str) -> Column:
    return F.array_distinct(F.transform(F.regexp_extract_all(text, F.lit(_TERM), F.lit(0)), lambda w: F.lower(w)))


def _entity(s: Column) -> Column:
    return F.concat(s["kind"], F.lit(":"), F.when(s["kind"].isin("card", "phone"), _digits(s["value"])).otherwise(F.lower(s["value"])))


def _helpers() -> dict[str, Column]:
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    return {"_text": text, "_h1": F.xxhash64(text), "_h2": F.xxhash64(text, F.lit(17))}


def _disclosing(docs: DataFrame, base: DataFrame, scratch: Scratch) -> DataFrame | None:
    """(_h1, _h2, _map): the disclosing terms that each text holds, with the ``bits`` left; None without any."""
    text = ["_h1", "_h2"]
    inside = base.where("w is not null").select(*text, "entities", "w").dropDuplicates(text)
    each = scratch.keep(inside.select(*text, F.explode("w").alias("term")))
    if not each.take(1):
        return None
    entities = inside.select(*text, F.explode("entities").alias("entity"))
    recurring = entities.join(entities.groupBy("entity").agg(F.count(F.lit(1)).alias("c")).where("c > 1").select("entity"), "entity")
    both = recurring.join(each, text).groupBy("entity", "term").agg(F.count(F.lit(1)).alias("both")).groupBy("term").agg(F.max("both").alias("both"))
    around = each.groupBy("term").agg(F.count(F.lit(1)).alias("around")).join(both, "term", "left").withColumn("both", F.coalesce("both", F.lit(1)))
    # texts that hold the term are at least those that hold it beside some entity
    around = scratch.keep(around.where(F.log2(F.col("around") / F.col("both")) <= GENERALISE_BITS))

    # texts without an entity: one count a term, with the least and greatest hashes of its texts
    plain = docs.withColumns(_helpers()).select(*text, "_text").where(~_has_entity("_text"))
    outside = plain.select(*text, F.explode(_terms("_text")).alias("term"))
    ends = [f(c).alias(f"{n}{c}") for c in text for n, f in (("lo", F.min), ("hi", F.max))]
    met = scratch.keep(around.join(outside.groupBy("term").agg(F.count(F.lit(1)).alias("rows"), *ends), "term", "left"))
    lone = met.where("rows is not null and lo_h1 = hi_h1 and lo_h2 = hi_h2").select("term", "around", "both", (F.col("around") + 1).alias("df"))
    none = met.where("rows is null").select("term", "around", "both", F.col("around").alias("df"))
    several = met.where(f"(lo_h1 <> hi_h1 or lo_h2 <> hi_h2) and log2((around + 2) / both) <= {GENERALISE_BITS}").select("term", "around", "both")
    n = several.count()
    counted = None
    if n:
        several = scratch.keep(several)
        holders = outside.join(F.broadcast(several.select("term")) if n <= BROADCAST_TERMS else several.select("term"), "term").select("term", *text).distinct()
        holders = scratch.keep(holders)
        counted = several.join(holders.groupBy("term").agg(F.count(F.lit(1)).alias("n")), "term").select("term", "around", "both", (F.col("around") + F.col("n")).alias("df"))
    every = lone.union(none) if counted is None else lone.union(none).union(counted)
    terms = scratch.keep(every.select("term", F.round(F.log2(F.col("df") / F.col("both")), 9).alias("bits")).where(F.col("bits") <= GENERALISE_BITS))
    if not terms.take(1):
        return None
    held = each.join(terms, "term").select("term", "bits", *text)
    of_lone = met.where("rows is not null and lo_h1 = hi_h1 and lo_h2 = hi_h2").select("term", F.col("lo_h1").alias("_h1"), F.col("lo_h2").alias("_h2"))
    held = held.union(of_lone.join(terms, "term").select("term", "bits", *text))
    if counted is not None:
        held = held.union(holders.join(terms, "term").select("term", "bits", *text))
    return held.groupBy(*text).agg(F.map_from_entries(F.collect_list(F.struct("term", "bits"))).alias("_map"))  # a text's own terms


def _slots(keys: DataFrame, scratch: Scratch) -> DataFrame:
    """Which of FILTER_SLOTS parts of the hash space hold keys: a table of bounded size."""
    return F.broadcast(scratch.keep(keys.select(_slot().alias("_slot")).distinct()))


def _slot() -> Column:
    return F.pmod("_h1", F.lit(FILTER_SLOTS))


def find_personal_data(docs: DataFrame, scratch: Scratch | None = None) -> DataFrame:
    """(doc_id, base, terms, _h1, _h2) for every row: base spans and disclosing-term spans.

    Spans are (kind, start, end, value), in code points, end exclusive; term spans have the kind
    ``term`` and, as value, what replaces them. A null text counts as empty; nulls in other
    columns, repeated rows and further columns don't matter; an empty table gives an empty result.
    """
    scratch = scratch or Scratch(docs.sparkSession, "privacy")
    docs = docs.select("doc_id", "text")
    spotted = docs.withColumns(_helpers()).select("doc_id", "_h1", "_h2", "_text", base_spans("_text").alias("base"))
    spotted = spotted.select("doc_id", "_h1", "_h2", "_text", "base", F.array_distinct(F.transform("base", _entity)).alias("entities"))
    base = scratch.keep(spotted.select("doc_id", "_h1", "_h2", "base", "entities", F.when(F.size("entities") > 0, _terms("_text")).alias("w")))
    wanted = _disclosing(docs, base, scratch)
    none = F.expr(f"cast(array() as {_SPAN})")
    if wanted is None:
        return base.select("doc_id", "base", none.alias("terms"), "_h1", "_h2")
    wanted = scratch.keep(wanted)
    # only texts that may hold a term are shuffled; the join after it is exact
    texts = docs.withColumns(_helpers()).join(_slots(wanted, scratch), _slot() == F.col("_slot"), "left_semi")
    texts = texts.select("_h1", "_h2", "_text").join(wanted, ["_h1", "_h2"]).dropDuplicates(["_h1", "_h2"])
    spans = _located(_pieces("_text", _TERM), "term", lambda m: F.map_contains_key("_map", F.lower(m)))
    spans = F.transform(
        spans, lambda s: F.struct(s["kind"].alias("kind"), s["start"].alias("start"), s["end"].alias("end"), F.when(F.element_at("_map", F.lower(s["value"])) <= REMOVE_BITS, "").otherwise("[TERM]").alias("value"))
    )
    located = scratch.keep(texts.select("_h1", "_h2", spans.alias("terms")))
    outside = F.filter("terms", lambda s: ~F.exists("base", lambda b: (s["start"] < b["end"]) & (b["start"] < s["end"])))
    return base.drop("w", "entities").join(located, ["_h1", "_h2"], "left").select("doc_id", "base", F.coalesce(outside, none).alias("terms"), "_h1", "_h2")


def sanitise(docs: DataFrame, scratch: Scratch | None = None) -> DataFrame:
    """``docs`` with base spans replaced by their kind and disclosing terms generalised or removed.

    All columns, whatever their names, and rows stay; ``n_chars``, where there is one, follows
    the new text. A row without spans keeps its text as it is (null too). Overlapping spans are
    replaced once, by the earliest kind. Only rows whose texts may have spans are shuffled.
    """
    scratch = scratch or Scratch(docs.sparkSession, "privacy")
    found = find_personal_data(docs, scratch)
    marks = F.concat(
        F.transform("base", lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), F.concat(F.lit("["), F.upper(s["kind"]), F.lit("]")).alias("by"))),
        F.transform("terms", lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), s["value"].alias("by"))),
    )
    marked = found.where("size(base) > 0 or size(terms) > 0").select("_h1", "_h2", F.array_sort(marks).alias("_marks")).groupBy("_h1", "_h2").agg(F.first("_marks").alias("_marks"))
    marked = scratch.keep(marked)
    slots = _slots(marked, scratch)
    rows = carried(docs, **_helpers())
    same = rows.join(slots, _slot() == F.col("_slot"), "left_anti").select(*[F.col("row")[c].alias(c) for c in docs.columns])
    rows = rows.join(slots, _slot() == F.col("_slot"), "left_semi").join(marked, ["_h1", "_h2"], "left")
    step = lambda acc, s: F.when(
        s["start"] >= acc["at"], F.struct(s["end"].alias("at"), F.concat(acc["out"], F.substring(F.col("_text"), acc["at"] + 1, s["start"] - acc["at"]), s["by"]).alias("out"))
    ).otherwise(F.struct(F.greatest(acc["at"], s["end"]).alias("at"), acc["out"].alias("out")))
    done = F.aggregate("_marks", F.struct(F.lit(0).alias("at"), F.lit("").alias("out")), step, lambda acc: F.concat(acc["out"], F.substring(F.col("_text"), acc["at"] + 1, F.length(F.col("_text")))))
    rows = rows.select("row", F.when(F.col("_marks").isNotNull(), done).alias("new"))
    out = {c: F.col("row")[c] for c in docs.columns}
    out["text"] = F.coalesce("new", out["text"])
    if "n_chars" in out:
        out["n_chars"] = F.coalesce(F.length("new").cast(docs.schema["n_chars"].dataType), out["n_chars"])
    return rows.select(*[v.alias(c) for c, v in out.items()]).union(same)


def digest(found: DataFrame) -> DataFrame:
    """The counts, digest and span list of each row."""
    count = lambda k: F.size(F.filter("base", lambda s: s["kind"] == k)).cast("long").alias(f"n_{k}")
    return found.select("doc_id", *[count(k) for k in KINDS], F.sha2(joined(F.col("base")), 256).alias("base_sha256"), joined(F.concat("base", "terms")).alias("spans"))
