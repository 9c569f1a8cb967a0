"""Conditions: conjunctions of equalities and disjunctions of them, from literals or from a predicate text."""

from __future__ import annotations

import re
from collections.abc import Iterable, Mapping
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

Conj = tuple[tuple[str, object], ...]
_WORDS = ("AND", "OR", "IN", "NOT")


def _tokens(text: str) -> list[str]:
    """The whole text as tokens; a character that starts none raises."""
    out, at = [], 0
    while at < len(text):
        m = re.compile(r"\s+|'(?:[^']|'')*'|[A-Za-z_]\w*|-?\d+(?![\w.])|[(),=]").match(text, at)
        if not m:
            raise ValueError(f"can't read {text[at : at + 20]!r}")
        out += [m[0]] if m[0].strip() else []
        at = m.end()
    return out


def conj(values: Mapping[str, object]) -> Conj:
    return tuple(sorted(values.items()))


@dataclass(frozen=True)
class Dnf:
    """Disjuncts in order; attribute sets and whole disjuncts may repeat."""

    disjuncts: tuple[Conj, ...]

    @classmethod
    def of(cls, *disjuncts: Mapping[str, object]) -> Dnf:
        return cls(tuple(conj(d) for d in disjuncts))

    @property
    def patterns(self) -> list[frozenset[str]]:
        return list(dict.fromkeys(frozenset(a for a, _ in d) for d in self.disjuncts))

    @property
    def is_true(self) -> bool:
        """An empty conjunction makes the whole condition true."""
        return any(not d for d in self.disjuncts)

    def simplified(self) -> Dnf:
        """Without repeated disjuncts and those that another one contains. Optional: it lowers m, not the law."""
        sets = [frozenset(d) for d in dict.fromkeys(self.disjuncts)]
        return Dnf(tuple(tuple(sorted(d)) for d in sets if not any(o < d for o in sets)))

    def column(self) -> Column:
        out = F.lit(False)
        for d in self.disjuncts:
            one = F.lit(True)
            for a, v in d:
                one = one & (F.col(a) == F.lit(v))
            out = out | one
        return out

    @classmethod
    def from_predicate(cls, text: str, max_disjuncts: int = 4096) -> Dnf:
        """Equalities, ``IN`` lists, AND, OR and parentheses; AND over OR is distributed, contradictions go.

        Values are strings in single quotes and whole numbers. Anything else raises ValueError.
        """
        tokens, at = _tokens(text), 0

        def peek() -> str:
            return tokens[at].upper() if at < len(tokens) else ""

        def take(*allowed: str) -> str:
            nonlocal at
            if at == len(tokens):
                raise ValueError(f"{text!r} ends too early")
            if allowed and tokens[at].upper() not in allowed:
                raise ValueError(f"can't read {tokens[at]!r}: {' or '.join(allowed)} must stand there")
            at += 1
            return tokens[at - 1]

        def value() -> object:
            t = take()
            if t[0] == "'":
                return t[1:-1].replace("''", "'")
            if not re.fullmatch(r"-?\d+", t):
                raise ValueError(f"can't read {t!r} as a value")
            return int(t)

        def atom() -> list[dict]:
            if peek() == "(":
                take()
                out = either()
                take(")")
                return out
            name = take()
            if not re.fullmatch(r"[A-Za-z_]\w*", name) or name.upper() in _WORDS:
                raise ValueError(f"can't read {name!r} as an attribute")
            if peek() == "IN":
                take(), take("(")
                out = [{name: value()}]
                while peek() == ",":
                    take()
                    out.append({name: value()})
                take(")")
                return out
            take("=", "IN")
            return [{name: value()}]

        def both() -> list[dict]:
            out = atom()
            while peek() == "AND":
                take()
                right = atom()
                if len(out) * len(right) > max_disjuncts:
                    raise ValueError(f"more than {max_disjuncts} disjuncts")
                out = [a | b for a in out for b in right if all(a[k] == b[k] for k in a.keys() & b.keys())]
            return out

        def either() -> list[dict]:
            out = both()
            while peek() == "OR":
                take()
                out = out + both()
            return out

        found = either()
        if at != len(tokens):
            raise ValueError(f"can't read {' '.join(tokens[at:])}")
        return cls.of(*found)


def dnf_requests(spark: SparkSession, ops: Iterable[Dnf], types: Mapping[str, T.DataType]) -> DataFrame:
    """(op_id, disjunct_id, pattern_id, attributes...): one row for each disjunct, null where it says nothing."""
    ops = list(ops)
    patterns = list(dict.fromkeys(p for d in ops for p in d.patterns))
    attrs = sorted({a for p in patterns for a in p})
    rows = [(o, j, patterns.index(frozenset(a for a, _ in c)), *(dict(c).get(a) for a in attrs)) for o, d in enumerate(ops) for j, c in enumerate(d.disjuncts)]
    schema = T.StructType([T.StructField("op_id", T.LongType()), T.StructField("disjunct_id", T.IntegerType()), T.StructField("pattern_id", T.IntegerType()), *(T.StructField(a, types[a]) for a in attrs)])
    return spark.createDataFrame(rows, schema)
