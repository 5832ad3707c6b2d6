"""Licence detection by ordered signature rules.

Rules are regular expressions over normalised words: hand-written signatures, and the Creative Commons licences by their
parts and versions. A keyword prefilter first keeps texts that hold any keyword at all, then rules whose own keyword the text holds; only those run.
Detections that lie inside another detection's words are suppressed, and of detections over the same words the rule that
comes first wins; base phrases are exempt. Everything happens inside one row, so the operator has no shuffle.
"""

from __future__ import annotations

import json
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ALNUM_WORD, ascii_lower, fresh, settled
from .license_signatures import signatures

#: Base phrases and their labels: fixed values.
BASE = (
    ("under the mit license", "mit"),
    ("apache license version 2", "apache-2"),
    ("cc by nc", "cc-by-nc"),
)

CC_PARTS = (("by", "attribution"), ("nc", "non ?commercial"), ("sa", "share ?alike"), ("nd", "no ?deriv(?:ative)?s?(?: works)?"))
CC_KINDS = (("by",), ("by", "sa"), ("by", "nc"), ("by", "nd"), ("by", "nc", "sa"), ("by", "nc", "nd"))


def rules() -> list[dict]:
    """All rules in order of priority, first ones first: label, keywords (any of them must occur), regex, weight, base."""
    found: list[tuple[str, str, str, float, bool]] = [(label, phrase, phrase, 1.0, True) for phrase, label in BASE]
    for kind in CC_KINDS:
        label, short = "cc-" + "-".join(kind), "cc " + " ".join(kind)
        long = "creative commons " + " ".join(dict(CC_PARTS)[p] for p in kind)
        for version in ("4", "3", "2 5", "2", ""):
            tail = f" {version}(?: 0)?" if version else ""
            stamp = f"{label}-{version.replace(' ', '.')}" if version else label
            found += [(stamp, "cc by", f"{short}{tail}", 0.9, False), (stamp, "creative commons", f"{long}{tail}(?: (?:international|unported|generic))?(?: licen[cs]e)?", 1.0, False)]
    found += [(label, keywords, regex, weight, False) for label, keywords, weight, regex in signatures()]
    return [{"label": a, "keywords": k.split("|"), "regex": f"(?<![^ ]){r}(?![^ ])", "weight": w, "base": b, "priority": i} for i, (a, k, r, w, b) in enumerate(found)]


#: Every signature above holds one of these, or the two words of SHORT.
ANY_KEYWORD = ("licen", "spdx", "copyright", "reserved", "public domain", "publicdomain", "permission", "redistribut", "unencumbered", "warranty", "proprietary", "d under ", "clause bsd", "original bsd", "new bsd", "modified bsd", "revised bsd", "simplified bsd", "mozilla org mpl", "datenlizenz", "available under ", "acknowledg", "apache software foundation", "contributors may be used", "gpl", "creative commons", "perl itself", "altered source versions", "do what the fuck", "cc0", "openssl project", "independent jpeg group", "used for good not evil", "unauthorized ", "be reproduced", "be copied", "be redistributed", "be distributed", "nasa open source", "mulan psl", "commons clause", "as far as i am concerned", "non commercial", "noncommercial", "personal use only", "for research ", "reuse allowed", "free to use", "see copying", "see the copying", "see file copying", "see the file copying", "terms of use", "derechos", "droits", "rechte vorbehalten")
SHORT = r"cc[^0-9a-z]+by"

_RULE_TYPE = "array<struct<label:string,keywords:array<string>,regex:string,weight:double,base:boolean,priority:int>>"
_HIT_TYPE = "array<struct<s:int,e:int,priority:int,label:string,weight:double,base:boolean>>"
_OPEN, _SHUT = "\x01", "\x02"


def _hits(norm: Column, rule: Column) -> Column:
    """Word spans of one rule's matches, found by setting marks around each match and looking at the marked words."""
    marked = F.split(F.regexp_replace(norm, rule["regex"], F.lit(f"{_OPEN}$0{_SHUT}")), " ")
    at = F.transform(marked, lambda w, i: F.struct(i.alias("i"), w.startswith(_OPEN).alias("o"), w.endswith(_SHUT).alias("c")))
    starts = F.transform(F.filter(at, lambda x: x["o"]), lambda x: x["i"])
    ends = F.transform(F.filter(at, lambda x: x["c"]), lambda x: x["i"])
    return F.zip_with(starts, ends, lambda s, e: F.struct(s.alias("s"), e.alias("e"), rule["priority"].alias("priority"), rule["label"].alias("label"), rule["weight"].alias("weight"), rule["base"].alias("base")))


def scan_licenses(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """Adds n_words, n_base, first_word, last_word, base_labels, labels and score.

    A null text counts as empty: no words, no labels (empty strings), null places, score 0. Of detections over the same words
    the earliest rule's label stands; texts are scanned whole, whatever their length. Repeated rows get equal results; an empty table gives an empty result. Input columns named like an output column are replaced.
    """
    table = F.from_json(F.lit(json.dumps(rules())), _RULE_TYPE)
    text = F.coalesce(F.col(text_col), F.lit(""))
    first = fresh(docs.withColumn("__text", text), "n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score")
    first = settled(first, {"n_words": F.regexp_count(F.col("__text"), F.lit(ALNUM_WORD)).cast("long")})
    text_ = F.col("__text")
    plain = F.regexp_replace(F.lower(text_), r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+", " ")
    first = first.withColumn("__plain", plain)
    some = reduce(lambda a, b: a | b, [F.contains(F.col("__plain"), F.lit(k)) for k in ANY_KEYWORD])
    some = some | (F.contains(F.col("__plain"), F.lit("cc")) & F.rlike(F.col("__plain"), F.lit(SHORT)))
    gated = F.when(some, F.trim(F.regexp_replace(ascii_lower(text_), r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+", " ")))
    first = first.withColumn("__norm", gated)
    live = F.filter(table, lambda r: F.exists(r["keywords"], lambda k: F.contains(F.col("__norm"), k)) & F.rlike(F.col("__norm"), r["regex"]))
    hits = F.flatten(F.transform(live, lambda r: _hits(F.col("__norm"), r)))
    first = first.withColumn("__hits", F.when(F.col("__norm").isNotNull(), hits).otherwise(F.array().cast(_HIT_TYPE)))
    base = F.filter(F.col("__hits"), lambda h: h["base"])
    # in order of start, longest first and earliest rule first, a hit lies inside another one iff an earlier one ends no sooner
    ranked = F.array_sort(F.transform(F.col("__hits"), lambda h: F.struct(h["s"].alias("s"), (-h["e"]).alias("ne"), h["priority"].alias("priority"), h["label"].alias("label"), h["weight"].alias("weight"))))
    start = F.struct(F.lit(-1).alias("far"), F.array().cast("array<string>").alias("labels"), F.lit(0.0).alias("best"))
    swept = F.aggregate(ranked, start, lambda acc, h: F.when(-h["ne"] > acc["far"], F.struct((-h["ne"]).alias("far"), F.array_union(acc["labels"], F.array(h["label"])).alias("labels"), F.greatest(acc["best"], h["weight"]).alias("best"))).otherwise(acc))
    first = first.withColumn("__base", base).withColumn("__swept", swept)
    base_labels = F.array_sort(F.array_distinct(F.transform(F.col("__base"), lambda h: h["label"])))
    out = settled(first, {
        "n_base": F.size("__base").cast("long"),
        "first_word": F.array_min(F.transform(F.col("__base"), lambda h: h["s"])).cast("long"),
        "last_word": F.array_max(F.transform(F.col("__base"), lambda h: h["s"])).cast("long"),
        "base_labels": F.array_join(base_labels, ","),
        "labels": F.array_join(F.array_sort(F.array_union(base_labels, F.col("__swept")["labels"])), ","),
        "score": F.col("__swept")["best"],
    })
    return out.drop("__text", "__plain", "__norm", "__hits", "__base", "__swept")
