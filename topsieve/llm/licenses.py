"""Licence scans: fixed phrases, and an exact set-similarity join of text blocks with licence notices. DataFrame operations only."""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import fresh

#: Phrases and their labels.
PHRASES = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}
#: Short public licence notices and their labels; the templates of the join.
NOTICES = [
    ("apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("mit", "Released under the MIT License."),
    ("gpl-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("gpl-2.0", "This work is licensed under the GNU General Public License, version 2."),
    ("lgpl-3.0", "Licensed under the GNU Lesser General Public License, version 3."),
    ("cc-by-4.0", "Licensed under CC BY 4.0."),
    ("cc-by-sa-4.0", "Licensed under CC BY-SA 4.0."),
    ("cc-by-nc-4.0", "Licensed under CC BY-NC 4.0."),
    ("bsd-3-clause", "Redistribution and use in source and binary forms, with or without modification, are permitted."),
    ("mpl-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."),
    ("cc0-1.0", "To the extent possible under law, the author has waived all copyright and related rights to this work."),
    ("all-rights-reserved", "Copyright. All rights reserved."),
]
THRESHOLD = 0.9
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: ASCII characters that part words: all but digits and letters.
PARTS = "".join(chr(c) for c in range(0x80) if not chr(c).isalnum())


def spaced(text: Column) -> Column:
    """The text with A-Z lower-cased and every parting character as a space, one space more at either end. One pass of `translate`: several times as fast as a regular expression."""
    return F.concat(F.lit(" "), F.translate(F.coalesce(text, F.lit("")), UPPER + PARTS, LOWER + " " * len(PARTS)), F.lit(" "))


def words_in(spaced_text: Column) -> Column:
    return F.array_remove(F.split(spaced_text, " "), "")


def holds(words: Column, wanted) -> Column:
    """Whether an array of words holds any of these: one set lookup a word, for however many are wanted."""
    return F.arrays_overlap(words, F.array(*map(F.lit, sorted(wanted)))) if wanted else F.lit(False)


@dataclass(frozen=True)
class Template:
    label: str
    tokens: tuple[str, ...]  # distinct, the rarest first
    need: int  # tokens that a block must hold

    @property
    def prefix(self) -> tuple[str, ...]:
        """A block that holds `need` of the tokens holds one of these."""
        return self.tokens[: len(self.tokens) - self.need + 1]


def token_counts(docs: DataFrame, tokens: list[str], text_col: str = "text") -> dict[str, int]:
    """How often each of these tokens occurs in all texts. The result is as small as the template vocabulary; counts are aggregated before the shuffle."""
    found = docs.select(F.explode(F.split(spaced(F.col(text_col)), " ")).alias("w")).where(F.col("w").isin(*tokens))
    return {r["w"]: r["n"] for r in found.groupBy("w").agg(F.count("*").alias("n")).collect()}


def templates(docs: DataFrame, notices=NOTICES, threshold: float = THRESHOLD, text_col: str = "text") -> list[Template]:
    sets = [(label, set(text.translate(str.maketrans(UPPER + PARTS, LOWER + " " * len(PARTS))).split(" ")) - {""}) for label, text in notices]
    count = token_counts(docs, sorted(set().union(*(s for _, s in sets))), text_col)
    rank = lambda w: (count.get(w, 0), w)
    return [Template(label, tuple(sorted(s, key=rank)), max(1, math.ceil(threshold * len(s) - 1e-9))) for label, s in sets if s]


class Index:
    """The templates as literal columns: by token of a prefix, the templates that have it there and its place; for each template its tokens and how many a block must hold."""

    def __init__(self, ts: list[Template]):
        rare = sorted({w for t in ts for w in t.prefix})
        entry = lambda w: F.array(*[F.struct(F.lit(i).alias("t"), F.lit(t.prefix.index(w) + 1).alias("place")) for i, t in enumerate(ts) if w in t.prefix])
        self.by_token = F.map_from_arrays(F.array(*map(F.lit, rare)), F.array(*map(entry, rare)))
        self.tokens = F.array(*[F.array(*map(F.lit, t.tokens)) for t in ts])
        self.need = F.array(*[F.lit(t.need) for t in ts])
        self.label = F.array(*[F.lit(t.label) for t in ts])
        self.rare = F.array(*map(F.lit, rare))

    def matches(self, block: Column) -> Column:
        """The templates that a block (its number and distinct words) contains. Candidates are those with a prefix token in the block: looked up, not tried one by one. From the first shared token on in global
        order (its place) a template must have tokens enough, and the block must be long enough; what passes is counted whole."""
        words = block["words"]
        found = F.flatten(F.transform(F.array_intersect(self.rare, words), lambda w: F.element_at(self.by_token, w)))
        best = F.array_distinct(F.transform(found, lambda c: F.struct(c["t"].alias("t"), F.array_min(F.transform(F.filter(found, lambda d: d["t"] == c["t"]), lambda d: d["place"])).alias("place"))))
        tokens, need = lambda c: F.element_at(self.tokens, c["t"] + 1), lambda c: F.element_at(self.need, c["t"] + 1)
        able = F.filter(best, lambda c: (F.size(tokens(c)) + 1 - c["place"] >= need(c)) & (F.size(words) >= need(c)))
        counted = F.transform(able, lambda c: F.struct(c["t"].alias("t"), F.size(F.array_intersect(tokens(c), words)).alias("shared")))
        return F.transform(F.filter(counted, lambda c: c["shared"] >= need(c)), lambda c: F.struct(block["block"].alias("block"), F.element_at(self.label, c["t"] + 1).alias("label"), (c["shared"] / F.size(tokens(c))).alias("containment")))


def scan(docs: DataFrame, notices=NOTICES, phrases: dict[str, str] = PHRASES, threshold: float = THRESHOLD, text_col: str = "text", block_sep: str = "\n") -> DataFrame:
    """docs (all columns; one named license is replaced) and a struct `license`: n_words; n_base, first_word, last_word and base_labels of the phrases; notices, an array of
    (block, label, containment) for every text block (a line) that holds at least `threshold` of a notice's distinct words.

    Exact: global token frequencies come from one pass over all texts; a block is looked at only if it holds a word of some template's
    prefix, an index of prefix tokens says which templates, and every such pair that can reach the threshold is verified. All is computed within a row: no explode, join or shuffle, so neither long texts nor hot lines or repeated rows meet anywhere. Null texts
    are empty: no words, no places, no notices."""
    ts = templates(docs, notices, threshold, text_col)
    rare = sorted({w for t in ts for w in t.prefix})
    held = fresh([*docs.columns, "license"], "spaced")
    t = F.col(held)
    place = " (?:" + "|".join(p.replace(" ", " +") for p in sorted(phrases, key=len, reverse=True)) + ")(?= )"
    # a set lookup of one word of each phrase comes first, so that few texts meet a regular expression
    marks = {max(p.split(" "), key=lambda w: (len(w), w)) for p in phrases}
    count = {p: F.regexp_count(t, F.lit(f" {p.replace(' ', ' +')}(?= )")) for p in phrases}
    out = docs.withColumn(held, spaced(F.col(text_col)))
    # words are counted where a blank is followed by none, so that no array of all words is made
    has = F.reduce(F.array(*[F.contains(t, F.lit(f" {w} ")) for w in sorted(marks)]), F.lit(False), lambda a, b: a | b) & F.rlike(t, F.lit(place)) if marks else F.lit(False)
    # not by regexp_instr and substring: one counts UTF-16 units, the other code points
    begin = F.size(words_in(F.regexp_extract(t, f"(?s)^(.*?){place}", 1)))
    # the last place starts after everything that a greedy match can put before it
    end = F.size(words_in(F.regexp_extract(t, f"(?s)^(.*){place}", 1)))
    total = reduce(lambda a, b: a + b, count.values()).cast("long")
    base = F.array_sort(F.array_distinct(F.filter(F.array(*[F.when(count[p] > 0, F.lit(x)) for p, x in phrases.items()]), lambda x: x.isNotNull())))
    index = Index(ts) if ts else None
    lines = F.transform(F.split(F.coalesce(F.col(text_col), F.lit("")), block_sep), lambda s, i: F.struct(i.alias("block"), F.split(spaced(s), " ").alias("words")))
    blocks = F.transform(F.filter(lines, lambda b: holds(b["words"], rare)), lambda b: F.struct(b["block"].alias("block"), F.array_distinct(F.array_remove(b["words"], "")).alias("words")))
    empty = F.array().cast("array<struct<block:int,label:string,containment:double>>")
    some = F.reduce(F.array(*[F.contains(t, F.lit(f" {w} ")) for w in rare]), F.lit(False), lambda a, b: a | b) if rare else F.lit(False)
    found = F.when(some, F.flatten(F.transform(blocks, index.matches))).otherwise(empty) if ts else empty
    n_words = F.regexp_count(t, F.lit(" [^ ]")).cast("long")
    fields = [n_words.alias("n_words"), F.when(has, total).otherwise(F.lit(0).cast("long")).alias("n_base"), F.when(has, begin.cast("long")).alias("first_word"), F.when(has, end.cast("long")).alias("last_word"), F.when(has, base).otherwise(F.array().cast("array<string>")).alias("base_labels"), found.alias("notices")]
    return out.withColumn("license", F.struct(*fields)).drop(held)
