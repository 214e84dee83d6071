"""Query graph: terms, triple patterns and groups."""

from __future__ import annotations

from dataclasses import dataclass, field


@dataclass(frozen=True)
class Term:
    """A variable (``?x``) or a constant label."""

    text: str

    @property
    def is_var(self) -> bool:
        return self.text.startswith("?")

    @property
    def name(self) -> str:
        return self.text[1:]


@dataclass(frozen=True)
class Pattern:
    s: Term
    p: Term
    o: Term

    @classmethod
    def of(cls, text: str) -> "Pattern":
        """From ``?x pred "object"``; the object may hold blanks."""
        s, p, o = text.split(None, 2)
        return cls(Term(s), Term(p), Term(o))

    def at(self, position: str) -> Term:
        return getattr(self, position)

    @property
    def bound(self) -> frozenset[str]:
        return frozenset(c for c in "spo" if not self.at(c).is_var)

    @property
    def variables(self) -> tuple[str, ...]:
        """Names in order of position, each once."""
        return tuple(dict.fromkeys(self.at(c).name for c in "spo" if self.at(c).is_var))

    def position(self, var: str) -> str:
        return next(c for c in "spo" if self.at(c).is_var and self.at(c).name == var)

    @property
    def constants(self) -> tuple[str, ...]:
        return tuple(self.at(c).text for c in "spo" if not self.at(c).is_var)


@dataclass(frozen=True)
class Path:
    """A property path: a predicate, or a combination of others.

    ``kind`` is one of pred, inv, seq, alt, plus, star and opt; ``parts`` are a label or paths.
    """

    kind: str
    parts: tuple

    @property
    def closed(self) -> bool:
        """Whether a repetition occurs anywhere in it."""
        return self.kind in ("plus", "star", "opt") or any(isinstance(p, Path) and p.closed for p in self.parts)


@dataclass
class Group:
    """A group of patterns with what is done to its bindings."""

    patterns: list[Pattern] = field(default_factory=list)
    optional: list["Group"] = field(default_factory=list)
    minus: list["Group"] = field(default_factory=list)
    union: list[list["Group"]] = field(default_factory=list)
    paths: list[tuple[Term, Path, Term]] = field(default_factory=list)
    values: list[tuple[list[str], list[tuple[str, ...]]]] = field(default_factory=list)
    exists: list[tuple[bool, "Group"]] = field(default_factory=list)
    subs: list["Group"] = field(default_factory=list)
    binds: list[tuple[str, str]] = field(default_factory=list)
    filters: list[str] = field(default_factory=list)
    select: list[str] = field(default_factory=list)
    distinct: bool = False
    form: str = "select"
    template: list[Pattern] = field(default_factory=list)
    described: list[Term] = field(default_factory=list)
    group_by: list[str] = field(default_factory=list)
    aggregates: list[tuple[str, str, bool, str]] = field(default_factory=list)
    having: list[str] = field(default_factory=list)
    order: list[tuple[str, bool]] = field(default_factory=list)
    limit: int | None = None
    offset: int = 0

    @classmethod
    def of(cls, *lines: str) -> "Group":
        return cls([Pattern.of(x) for x in lines])

    @property
    def variables(self) -> list[str]:
        """All that are visible outside, without those made for paths."""
        found = [v for p in self.patterns for v in p.variables]
        found += [t.name for s, _, o in self.paths for t in (s, o) if t.is_var]
        for g in [*self.optional, *(g for u in self.union for g in u)]:
            found += g.variables
        found += [v for names, _ in self.values for v in names]
        for g in self.subs:
            found += g.select or g.variables
        found += [v for _, v in self.binds]
        return [v for v in dict.fromkeys(found) if not v.startswith("_path")]
