"""Matching rules: similarity predicates, joined by AND into clauses and by OR into rules.

A rule can be written as text::

    jaccard(headline, words) >= 0.9 and edit(key) <= 2 or dice(body, grams 3) > 0.8
"""

from __future__ import annotations

import itertools
import json
import re
from dataclasses import dataclass, replace

from pyspark.sql import types as T

SET_MEASURES = ("jaccard", "dice", "cosine", "overlap", "containment", "overlap_coefficient")
PATTERNS = ("words", "grams", "items", "whole", "array")
RESIDUAL = ("absdiff",)


class RuleError(ValueError):
    """A rule that cannot be read, or does not fit the columns it is used on."""


@dataclass(frozen=True)
class Predicate:
    """One threshold test on one attribute. For edit and absdiff the value must stay at or
    below the threshold (below it if strict), else reach it (exceed it if strict). ``negate``
    asks that the test fails; such a predicate is only ever a residual."""

    attr: str
    measure: str
    threshold: float = 1.0
    elements: str = "words"
    q: int | None = None
    strict: bool = False
    negate: bool = False
    sep: str = ","

    def __post_init__(self):
        if self.measure not in (*SET_MEASURES, "edit", "exact", *RESIDUAL):
            raise RuleError(f"unknown measure {self.measure}")
        if self.elements not in PATTERNS:
            raise RuleError(f"unknown element pattern {self.elements}")
        if self.q is None and (self.measure == "edit" or self.elements == "grams"):
            object.__setattr__(self, "q", 2 if self.measure == "edit" else 3)
        t = self.threshold
        if self.measure in SET_MEASURES and self.measure != "overlap" and not 0 < t <= 1:
            raise RuleError(f"{self.measure} needs a threshold in (0, 1], not {t}")
        if self.measure == "overlap" and (t < 1 or t != int(t)):
            raise RuleError("overlap needs a whole number of elements")
        if self.measure == "edit" and (t < 0 or (self.strict and t == 0)):
            raise RuleError("an edit distance is not below 0")

    @property
    def bound(self) -> int:
        """The largest distance that an edit predicate accepts."""
        t = int(self.threshold)
        return t - 1 if self.strict and t == self.threshold else t

    @property
    def indexable(self) -> bool:
        return not self.negate and self.measure not in RESIDUAL

    @property
    def slot(self) -> tuple:
        """What the predicate reads: predicates with one slot share columns and an order."""
        if self.measure in SET_MEASURES:
            return (self.attr, self.elements, self.q if self.elements == "grams" else None, self.sep if self.elements == "items" else None)
        return (self.attr, "edit", self.q, None) if self.measure == "edit" else (self.attr, "value", None, None)

    def __and__(self, other) -> Clause:
        return Clause((self,)) & other

    def __or__(self, other) -> Rule:
        return Rule((Clause((self,)),)) | other

    def __str__(self) -> str:
        what = self.attr
        if self.measure in SET_MEASURES:
            what += {"grams": f", grams {self.q}", "items": f", items '{self.sep}'"}.get(self.elements, f", {self.elements}")
        elif self.measure == "edit" and self.q != 2:
            what += f", grams {self.q}"
        text = f"{self.measure}({what})"
        if self.measure != "exact":
            less = self.measure in ("edit", "absdiff")
            text += f" {'<' if less else '>'}{'' if self.strict else '='} {self.threshold:g}"
        return f"not {text}" if self.negate else text


@dataclass(frozen=True)
class Clause:
    predicates: tuple[Predicate, ...]

    def __and__(self, other) -> Clause:
        return Clause(self.predicates + (other.predicates if isinstance(other, Clause) else (other,)))

    def __or__(self, other) -> Rule:
        return Rule((self,)) | other

    def __str__(self) -> str:
        return " and ".join(map(str, self.predicates))


@dataclass(frozen=True)
class Rule:
    clauses: tuple[Clause, ...]

    @staticmethod
    def single(p: Predicate) -> Rule:
        """An attribute-level rule: one clause of one predicate."""
        return Rule((Clause((p,)),))

    def __or__(self, other) -> Rule:
        more = other.clauses if isinstance(other, Rule) else (other if isinstance(other, Clause) else Clause((other,)),)
        return Rule(self.clauses + more)

    @property
    def predicates(self) -> list[Predicate]:
        return [p for c in self.clauses for p in c.predicates]

    @property
    def attrs(self) -> list[str]:
        return list(dict.fromkeys(p.attr for p in self.predicates))

    def __str__(self) -> str:
        return " or ".join(map(str, self.clauses))

    def bind(self, schema_l: T.StructType, schema_r: T.StructType | None = None, mapping: dict[str, str] | None = None, allow_cartesian: bool = False) -> Rule:
        """The rule itself, once its attributes, types and anchors are found to fit."""
        for schema, names in ((schema_l, {}), (schema_r or schema_l, mapping or {})):
            kinds = {f.name: f.dataType for f in schema}
            for p in self.predicates:
                name = names.get(p.attr, p.attr)
                if name not in kinds:
                    raise RuleError(f"no attribute {name}")
                array = isinstance(kinds[name], T.ArrayType)
                if p.measure in SET_MEASURES and not (array or isinstance(kinds[name], T.StringType)):
                    raise RuleError(f"{p.measure} needs text or an array, {name} is {kinds[name].simpleString()}")
                if p.measure == "edit" and not isinstance(kinds[name], T.StringType):
                    raise RuleError(f"edit needs text, {name} is {kinds[name].simpleString()}")
                if p.measure in RESIDUAL and not isinstance(kinds[name], T.NumericType):
                    raise RuleError(f"absdiff needs a number, {name} is {kinds[name].simpleString()}")
                if (p.elements == "array") != array and p.measure in SET_MEASURES:
                    raise RuleError(f"{name}: the pattern 'array' goes with array columns, and only with them")
        for c in self.clauses:
            if not allow_cartesian and not any(p.indexable for p in c.predicates):
                raise RuleError(f"no predicate of '{c}' can be looked up in an index; allow_cartesian compares all pairs")
        return self


# Boolean expressions: ("and" | "or", [parts]), ("not", part) or a Predicate.


def to_dnf(expr, max_clauses: int = 256) -> Rule:
    """Any boolean expression as an OR of ANDs, negations pushed to the predicates."""

    def clauses(e, no: bool) -> list[tuple[Predicate, ...]]:
        if isinstance(e, Predicate):
            return [(replace(e, negate=e.negate != no),)]
        if isinstance(e, Clause):
            return clauses(("and", list(e.predicates)), no)
        if isinstance(e, Rule):
            return clauses(("or", list(e.clauses)), no)
        op, parts = e
        if op == "not":
            return clauses(parts, not no)
        held = [clauses(x, no) for x in parts]
        if (op == "or") != no:
            out = [c for h in held for c in h]
        else:
            out = [tuple(dict.fromkeys(p for c in combo for p in c)) for combo in itertools.product(*held)]
        if len(out) > max_clauses:
            raise RuleError(f"more than {max_clauses} clauses")
        return out

    return Rule(tuple(Clause(c) for c in clauses(expr, False)))


def _implies(a: Predicate, b: Predicate) -> bool:
    """Whether a true makes b true, for equal attribute, measure and elements."""
    if replace(a, threshold=1, strict=False) != replace(b, threshold=1, strict=False):
        return False
    if a.measure == "exact":
        return True
    low = a.measure in ("edit", "absdiff")
    if a.threshold != b.threshold:
        tight = (a.threshold < b.threshold) if low else (a.threshold > b.threshold)
        return tight != a.negate
    return (a.strict or not b.strict) if not a.negate else (b.strict or not a.strict)


def simplify(rule: Rule) -> Rule:
    """Without predicates that another of their clause implies, and without clauses that imply
    another clause. Keeps the order of what stays."""
    slim = []
    for c in rule.clauses:
        kept: list[Predicate] = []
        for i, p in enumerate(c.predicates):
            others = [x for j, x in enumerate(c.predicates) if j != i]
            if not any(_implies(x, p) and (not _implies(p, x) or x in kept) for x in others) and p not in kept:
                kept.append(p)
        slim.append(Clause(tuple(kept)))
    covers = lambda a, b: all(any(_implies(x, y) for x in b.predicates) for y in a.predicates)  # noqa: E731  b implies a
    out: list[Clause] = []
    for i, c in enumerate(slim):
        if not any(covers(d, c) and (not covers(c, d) or j < i) for j, d in enumerate(slim) if j != i):
            out.append(c)
    return Rule(tuple(out))


_TOKEN = re.compile(r"\s*(>=|<=|==|[()<>,=]|'[^']*'|[A-Za-z_]\w*|\d+(?:\.\d+)?)")


def parse_rule(text: str) -> Rule:
    """The rule that text states; AND binds tighter than OR, NOT tighter than both."""
    tokens, at = [], 0
    while at < len(text.rstrip()):
        m = _TOKEN.match(text, at)
        if not m:
            raise RuleError(f"cannot read the rule at {text[at : at + 20]!r}")
        tokens.append(m[1])
        at = m.end()
    tokens.append("")
    pos = 0

    def take(want: str | None = None) -> str:
        nonlocal pos
        got = tokens[pos]
        if want is not None and got.lower() != want:
            raise RuleError(f"{want!r} expected, not {got!r}")
        pos += 1
        return got

    def either():
        parts = [both()]
        while tokens[pos].lower() == "or":
            take()
            parts.append(both())
        return parts[0] if len(parts) == 1 else ("or", parts)

    def both():
        parts = [leaf()]
        while tokens[pos].lower() == "and":
            take()
            parts.append(leaf())
        return parts[0] if len(parts) == 1 else ("and", parts)

    def leaf():
        if tokens[pos].lower() == "not":
            take()
            return ("not", leaf())
        if tokens[pos] == "(":
            take()
            inner = either()
            take(")")
            return inner
        measure = take().lower()
        take("(")
        attr, elements, q, sep = take(), "words", None, ","
        if tokens[pos] == ",":
            take()
            elements = take().lower()
            if elements == "grams" and tokens[pos].isdigit():
                q = int(take())
            elif elements == "items" and tokens[pos].startswith("'"):
                sep = take()[1:-1]
        take(")")
        if measure == "exact":
            return Predicate(attr, "exact")
        sign, low = take(), measure in ("edit", "absdiff")
        if sign not in (("<", "<=") if low else (">", ">=")):
            raise RuleError(f"{measure} is compared with {'<=' if low else '>='}, not {sign!r}")
        number = float(take())
        return Predicate(attr, measure, number, "words" if low else elements, q, len(sign) == 1, sep=sep)

    out = either()
    if tokens[pos]:
        raise RuleError(f"cannot read the rule from {tokens[pos]!r} on")
    return to_dnf(out)


def rule_to_json(rule: Rule) -> str:
    return json.dumps([[vars(p) for p in c.predicates] for c in rule.clauses])


def rule_from_json(text: str) -> Rule:
    return Rule(tuple(Clause(tuple(Predicate(**p) for p in c)) for c in json.loads(text)))
