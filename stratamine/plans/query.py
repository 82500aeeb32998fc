"""A mining statement and the builder behind it.

    MINE ITEMSETS FROM <relation> BASKET BY <expr> ITEM <expr> LEVELS (<expr>, …)
    [WHERE <predicate>] [LINK <predicate> WITH <predicate>]
    SUPPORT (<p>%|<count>, …) [CONFIDENCE (<p>%, …)] [SCHEDULE <name>]

Relations, expressions and predicates are SQL over the given frames or the session's tables."""

from __future__ import annotations

import re
from dataclasses import dataclass
from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.thresholds import Thresholds, exact
from ..operators.between import mine_between
from ..operators.encode import encode_baskets, lookup
from ..operators.taxonomy import assign_codes
from .schedules import MiningResult, mine

CLAUSES = ("MINE ITEMSETS FROM", "BASKET BY", "ITEM", "LEVELS", "WHERE", "LINK", "WITH", "SUPPORT", "CONFIDENCE", "SCHEDULE")
REQUIRED = ("MINE ITEMSETS FROM", "BASKET BY", "ITEM", "LEVELS", "SUPPORT")


@dataclass(frozen=True)
class MiningQuery:
    relation: str
    basket: str
    item: str
    levels: tuple[str, ...]
    thresholds: Thresholds
    where: str | None = None
    link: tuple[str, str] | None = None
    schedule: str = "auto"

    def rows(self, spark: SparkSession, frames: dict[str, DataFrame]) -> DataFrame:
        """``tid, item``, the level columns and the sides of the task-relevant rows."""
        cols = [f"{self.basket} AS tid", f"{self.item} AS item", *(f"{e} AS level{i}" for i, e in enumerate(self.levels, 1))]
        if self.link:
            cols += [f"coalesce({p}, false) AS is_{side}" for p, side in zip(self.link, ("left", "right"))]
        names = {n: f"{{{n}}}" for n in frames}
        relation = re.sub(r"\b(" + "|".join(map(re.escape, frames)) + r")\b(?!\.)", lambda m: names[m[1]] + f" {m[1]}", self.relation) if frames else self.relation
        return spark.sql(f"SELECT {', '.join(cols)} FROM {relation}" + f" WHERE {self.where}" * bool(self.where), **frames)

    def run(self, spark: SparkSession, frames: dict[str, DataFrame] | None = None) -> MiningResult | DataFrame:
        """The itemsets of every level; with ``LINK`` the two-sided pairs."""
        rows = self.rows(spark, frames or {})
        names = [f"level{i}" for i in range(1, len(self.levels) + 1)]
        tax = assign_codes(rows.select("item", *names).distinct(), "item", names)
        if not self.link:
            return mine(encode_baskets(rows, tax), tax, self.thresholds, self.schedule)
        coded = rows.join(lookup(tax.items), "item").select("tid", "code", "is_left", "is_right")
        n = coded.select("tid").distinct().count()
        return mine_between(coded.where(F.col("is_left") | F.col("is_right")), tax, self.thresholds, n)


def _split(text: str) -> list[str]:
    """A parenthesised list, split at its outer commas."""
    text = text.strip()
    if not (text.startswith("(") and text.endswith(")")):
        raise ValueError(f"a list in parentheses was expected: {text}")
    out, depth, quoted, word = [], 0, False, ""
    for c in text[1:-1]:
        quoted ^= c == "'"
        depth += (not quoted) * ((c == "(") - (c == ")"))
        if c == "," and not depth and not quoted:
            out.append(word.strip())
            word = ""
        else:
            word += c
    return [*out, word.strip()]


def _threshold(text: str) -> Fraction | int:
    if text.endswith("%"):
        return exact(text[:-1].strip()) / 100
    if re.fullmatch(r"\d+", text):
        return int(text)
    raise ValueError(f"a share in per cent or a count was expected: {text}")


def parse(statement: str) -> MiningQuery:
    text = " ".join(statement.split()).rstrip("; ")
    marks, depth, quoted, at = [], 0, False, 0
    while at < len(text):
        c = text[at]
        quoted ^= c == "'"
        depth += (not quoted) * ((c == "(") - (c == ")"))
        if not depth and not quoted and (at == 0 or text[at - 1] == " "):
            found = next((k for k in CLAUSES if re.match(re.escape(k) + r"(?=[ (]|$)", text[at:], re.I)), None)
            if found:
                marks.append((at, at + len(found), found))
                at += len(found)
                continue
        at += 1
    parts = {k: text[e:n].strip() for (_, e, k), (n, _, _) in zip(marks, [*marks[1:], (len(text), 0, "")])}
    if len(parts) != len(marks):
        raise ValueError("a clause stands twice")
    for k in REQUIRED:
        if not parts.get(k):
            raise ValueError(f"{k} is missing")
    if ("LINK" in parts) != ("WITH" in parts):
        raise ValueError("LINK needs WITH")
    levels = tuple(_split(parts["LEVELS"]))
    minsup = tuple(map(_threshold, _split(parts["SUPPORT"])))
    minconf = tuple(map(_threshold, _split(parts["CONFIDENCE"]))) if "CONFIDENCE" in parts else ()
    if len(minsup) > len(levels) or (minconf and len(minconf) > len(minsup)):
        raise ValueError("more thresholds than levels")
    link = (parts["LINK"], parts["WITH"]) if "LINK" in parts else None
    return MiningQuery(parts["MINE ITEMSETS FROM"], parts["BASKET BY"], parts["ITEM"], levels, Thresholds(minsup, minconf), parts.get("WHERE"), link, parts.get("SCHEDULE", "auto").lower())


def mine_sql(spark: SparkSession, statement: str, frames: dict[str, DataFrame] | None = None):
    return parse(statement).run(spark, frames)
