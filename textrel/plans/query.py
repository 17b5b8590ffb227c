"""Soft queries: relations, similarity literals, and what makes them well formed."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from textrel.operators.index import StoredColumn


@dataclass(frozen=True, eq=False)
class TextRelation:
    """A frame with a key ``id``, text columns, and a tuple score in [0, 1].

    ``stored`` names columns whose vectors and statistics are kept with their index.
    """

    frame: DataFrame
    key: str = "id"
    score: str | None = None
    stored: dict[str, StoredColumn] = field(default_factory=dict)

    def rows(self) -> DataFrame:
        """Return (id, s): each tuple with its score; tuples without a positive score take no part."""
        score = F.coalesce(F.col(self.score).cast("double"), F.lit(0.0)) if self.score else F.lit(1.0)
        return self.frame.select(F.col(self.key).alias("id"), score.alias("s")).where("s > 0")

    def column(self, name: str) -> DataFrame:
        return self.frame.select(F.col(self.key).alias("id"), F.col(name).alias("text"))


@dataclass
class SoftQuery:
    """A conjunction: ``relations`` by alias, similarity literals and equality literals between
    variables written alias.column, and ``constants`` written $name.

    Equal variables have the same text, or, with ``eq_by`` "vector", the same
    words as often, whatever their order.
    """

    relations: dict[str, TextRelation]
    sims: list[tuple[str, str]] = field(default_factory=list)
    eqs: list[tuple[str, str]] = field(default_factory=list)
    constants: dict[str, str] = field(default_factory=dict)
    eq_by: str = "text"

    def validate(self) -> "SoftQuery":
        if self.eq_by not in ("text", "vector"):
            raise ValueError("texts are equal by text or by vector")
        if not self.relations:
            raise ValueError("a query needs a relation literal")
        used = [end for literal in self.sims + self.eqs for end in literal]
        for end in used:
            if end.startswith("$"):
                if end[1:] not in self.constants:
                    raise ValueError(f"unknown constant {end}")
                continue
            alias, _, column = end.partition(".")
            if alias not in self.relations:
                raise ValueError(f"{end} occurs in no relation literal")
            if column not in self.relations[alias].frame.columns:
                raise ValueError(f"relation {alias} has no column {column}")
        for a, b in self.sims:
            if a.startswith("$") and b.startswith("$"):
                raise ValueError("a similarity literal needs a variable")
            if a == b:
                raise ValueError("a variable is always similar to itself")
        for end in ("$" + c for c in self.constants):
            if end not in used:
                raise ValueError(f"constant {end} is not used")
        if any(end.startswith("$") for literal in self.eqs for end in literal):
            raise ValueError("equality literals join variables")
        return self

    def components(self) -> list[set[str]]:
        """Return the aliases (and constants) that literals connect, as separate sets."""
        sets = [{a} for a in self.relations] + [{"$" + c} for c in self.constants]
        for a, b in self.sims + self.eqs:
            ends = {owner(a), owner(b)}
            joined = set().union(*[s for s in sets if s & ends])
            sets = [s for s in sets if not s & ends] + [joined]
        return sets

    def repeated(self) -> list[tuple[str, str]]:
        """Return the pairs of aliases that stand for the same relation."""
        names = list(self.relations)
        return [(a, b) for i, a in enumerate(names) for b in names[i + 1 :] if self.relations[a].frame is self.relations[b].frame]

    def is_irredundant(self, answers: DataFrame) -> bool:
        """Tell whether no answer of positive score binds two literals of one relation to one tuple."""
        return all(answers.where((F.col(a) == F.col(b)) & (F.col("score") > 0)).isEmpty() for a, b in self.repeated())


def owner(end: str) -> str:
    """Return the alias of a variable, or the constant itself."""
    return end if end.startswith("$") else end.partition(".")[0]
