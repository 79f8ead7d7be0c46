"""License scans by ordered signature rules, with DataFrame functions only.

Texts become plain words (A-Z lowered, ASCII punctuation dropped). Each rule is a regular expression over
those words, tried only where its keyword occurs. A detection is suppressed if a detection of higher rank
(more priority, then more words, then the earlier rule) covers all of its words.

Defined cases: a null text is an empty text; texts without words have no detections and score 0; repeated
rows are scanned alike, one result each; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import json
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tuplesieve.llm.common import LOWER, UPPER, let, running, spans_between
from tuplesieve.llm.license_rules import GATES, PRIORITIES, RULES

#: ASCII characters that part words, and the words before lowering: digits, letters and everything beyond ASCII. A class
#: of single characters is a bit set to Java, several times as fast as one of ranges.
PARTING = "".join(f"\\x{c:02X}" for c in range(128) if not chr(c).isalnum())
RAW_WORD = f"[^{PARTING}]+"
BASE_PHRASES = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}
#: The raw text of "cc by" (any punctuation between), which no part of one word shows.
CC = f"cc(?<![a-z0-9]cc)[{PARTING}]"


def rules() -> list[tuple[int, str, str, str, int, float]]:
    """(order, label, keyword, expression over whole words, priority, confidence)."""
    return [(k, label, keyword, f"(?<![^ ])(?:{e})(?![^ ])", p, c) for k, (label, keyword, p, c, e) in enumerate(RULES)]


def gate(low: Column) -> Column:
    """Whether any rule or base phrase can match a lowered text. Lowering by Unicode maps A-Z as the contract does, and
    more."""
    return reduce(lambda x, y: x | y, [F.contains(low, F.lit(g)) for g in GATES]) | (F.contains(low, F.lit("cc")) & low.rlike(CC))


def words_of(text: Column) -> Column:
    """The text's words, A-Z lowered, joined by one space."""
    return F.array_join(F.regexp_extract_all(F.translate(text, UPPER, LOWER), F.lit(RAW_WORD), F.lit(0)), " ")


def blanks(part: Column) -> Column:
    return F.length(part) - F.length(F.replace(part, F.lit(" "), F.lit("")))


def in_words(spans: Column) -> Column:
    """Spans measured in blanks, as spans of words (end exclusive)."""
    return F.transform(spans, lambda s: F.struct(s["start"].alias("start"), (s["end"] + 1).alias("end")))


def detections(plain: Column) -> Column:
    """array<struct<start,before,above,k>> of all rules before suppression, sorted: start, minus end, minus priority,
    rule. Every pattern is a literal, so it is compiled once, and a rule is tried only if its keyword is there."""
    by_keyword: dict[str, list[Column]] = {}
    for k, _, keyword, e, p, _ in rules():
        seen = F.struct(F.lit(k).alias("k"), F.lit(-p).alias("above"), F.regexp_extract_all(plain, F.lit(e), F.lit(0)).alias("hits"), F.split(plain, e, -1).alias("pieces"))
        by_keyword.setdefault(keyword, []).append(F.when(F.regexp_like(plain, F.lit(e)), seen))
    tried = F.array(*[F.when(F.contains(plain, F.lit(word)), F.array(*found)) for word, found in by_keyword.items()])
    live = F.filter(F.flatten(F.filter(tried, lambda x: x.isNotNull())), lambda x: x.isNotNull())

    def found(r: Column) -> Column:
        spans = in_words(spans_between(r["hits"], r["pieces"], blanks))
        return F.transform(spans, lambda s: F.struct(s["start"].alias("start"), (-s["end"]).alias("before"), r["above"].alias("above"), r["k"].alias("k")))

    return F.array_sort(F.flatten(F.transform(live, found)))


def unsuppressed(found: Column) -> Column:
    """Drops each detection that one of higher rank covers: more priority, then more words, then the earlier rule.

    In the sorted order all covers of higher rank come before, and of one priority each cover has a higher rank. So a
    detection stays if, of those before it with its priority or a higher one, none ends where it ends or later: an
    exact sweep with one running maximum for each priority."""
    n = F.size(found)

    def latest(level: int) -> Column:
        ends = running(F.transform(found, lambda x: F.when(x["above"] <= -level, -x["before"]).otherwise(-1)), F.greatest)
        return F.concat(F.array(F.lit(-1)), F.slice(ends, F.lit(1), n - 1))

    def sweep(levels: Column) -> Column:
        return F.filter(found, lambda x, i: F.element_at(F.element_at(levels, -x["above"]), i + 1) < -x["before"])

    return F.when(n > 1, let(F.array(*[latest(p) for p in PRIORITIES]), sweep)).otherwise(found)


def places(plain: Column, phrase: str, label: str) -> Column:
    """array<struct<start,label>>: where the phrase's words stand consecutively."""
    e = f"(?<![^ ]){phrase}(?![^ ])"
    found = let(F.regexp_extract_all(plain, F.lit(e), F.lit(0)), lambda hits: F.when(F.size(hits) > 0, spans_between(hits, F.split(plain, e, -1), blanks)))
    return F.coalesce(F.transform(found, lambda s: F.struct(s["start"].alias("start"), F.lit(label).alias("label"))), F.array().cast("array<struct<start:int,label:string>>"))


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of docs: id, n_words, base places of the four contract phrases, kept detections, score.

    base: array<struct<start,label>>; detections: array<struct<start,end,label,confidence>> after suppression.
    The score is the largest confidence."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    low = docs.select(F.col(id_col), text.alias("_text"), F.lower(text).alias("_low"))
    first = low.select(id_col, F.regexp_count("_text", F.lit(RAW_WORD)).cast("long").alias("n_words"), F.when(gate(F.col("_low")), words_of(F.col("_text"))).otherwise(F.lit("")).alias("_plain"))
    plain = F.col("_plain")
    base = F.flatten(F.array(*[places(plain, phrase, label) for phrase, label in BASE_PHRASES.items()]))
    none = F.array().cast("array<struct<start:int,end:int,label:string,confidence:double>>")
    table = F.from_json(F.lit(json.dumps([{"label": r[1], "c": r[5]} for r in rules()])), "array<struct<label:string,c:double>>")

    def named(d: Column) -> Column:
        rule = F.element_at(table, d["k"] + 1)
        return F.struct(d["start"].alias("start"), (-d["before"]).alias("end"), rule["label"].alias("label"), rule["c"].alias("confidence"))

    kept = F.transform(let(detections(plain), unsuppressed), named)
    nothing = plain == ""
    out = first.select(id_col, "n_words", F.when(~nothing, base).otherwise(F.array().cast("array<struct<start:int,label:string>>")).alias("base"), F.when(~nothing, kept).otherwise(none).alias("detections"))
    return out.withColumn("score", F.coalesce(F.array_max(F.transform("detections", lambda d: d["confidence"])), F.lit(0.0)))


def digest(docs: DataFrame) -> DataFrame:
    """The contract's columns, one row per document."""
    starts = F.transform("base", lambda b: b["start"].cast("long"))
    base = F.transform("base", lambda b: b["label"])
    labels = lambda x: F.array_join(F.array_sort(F.array_distinct(x)), ",")
    return scan(docs).select(
        "doc_id",
        "n_words",
        F.size("base").cast("long").alias("n_base"),
        F.array_min(starts).alias("first_word"),
        F.array_max(starts).alias("last_word"),
        labels(base).alias("base_labels"),
        labels(F.concat(base, F.transform("detections", lambda d: d["label"]))).alias("labels"),
        "score",
    )
