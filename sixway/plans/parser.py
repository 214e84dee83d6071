"""From query text to the query graph: a recursive-descent parser with positions in its errors.

Covers SELECT (DISTINCT, *, aggregates), ASK, CONSTRUCT and DESCRIBE; basic graph patterns
with ``;`` ``,`` and ``a``, prefixes, literals and property paths; FILTER with EXISTS and
NOT EXISTS, OPTIONAL, UNION, MINUS, VALUES, BIND, sub-SELECT; GROUP BY, HAVING, ORDER BY,
LIMIT and OFFSET. Paths without repetition become patterns here.
"""

from __future__ import annotations

import re
from itertools import count

from .algebra import Group, Path, Pattern, Term

_TOKEN = re.compile(r"""\s*(?:(?P<iri><[^<>\s]*>)|(?P<var>\?[A-Za-z_]\w*)|(?P<lit>"(?:[^"\\]|\\.)*")|(?P<num>[+-]?\d+(?:\.\d+)?)|(?P<op><=|>=|!=|&&|\|\||[{}().;,*=<>!/|^+?-])|(?P<word>[A-Za-z_][\w-]*(?::[\w#-]*)*|:[\w-]+))""")
AGGREGATES = ("COUNT", "SUM", "AVG", "MIN", "MAX", "SAMPLE", "GROUP_CONCAT")
COMPARED = ("<", ">", "<=", ">=", "=", "!=")
#: Functions on the text of a term, and their SQL names.
TEXT = {"STRSTARTS": "startswith", "STRENDS": "endswith", "CONTAINS": "contains", "REGEX": "rlike", "LCASE": "lower", "UCASE": "upper", "STRLEN": "length", "STR": "string"}


class QuerySyntaxError(ValueError):
    """Says where the text stops making sense."""


def number(label: str) -> str:
    """SQL of a literal's numeric value, null for anything else."""
    return f"try_cast(trim(BOTH '\"' FROM {label}) AS decimal(38,6))"


class _Reader:
    def __init__(self, text: str):
        self.text, self.at, self.tokens = text, 0, []
        self.fresh = count()
        pos = 0
        while text[pos:].strip():
            m = _TOKEN.match(text, pos)
            if not m:
                raise QuerySyntaxError(f"unexpected character at position {pos + len(text[pos:]) - len(text[pos:].lstrip())}")
            self.tokens.append((m.lastgroup, m[m.lastgroup], m.start(m.lastgroup)))
            pos = m.end()

    def peek(self, ahead: int = 0) -> str:
        return self.tokens[self.at + ahead][1] if self.at + ahead < len(self.tokens) else ""

    def kind(self, ahead: int = 0) -> str:
        return self.tokens[self.at + ahead][0] if self.at + ahead < len(self.tokens) else "end"

    def next(self) -> str:
        if self.at >= len(self.tokens):
            raise QuerySyntaxError(f"the text ends too early at position {len(self.text)}")
        self.at += 1
        return self.tokens[self.at - 1][1]

    def word(self, *words: str) -> bool:
        if self.peek().upper() in words:
            self.at += 1
            return True
        return False

    def expect(self, *what: str) -> str:
        if self.peek().upper() not in what:
            where = self.tokens[self.at][2] if self.at < len(self.tokens) else len(self.text)
            raise QuerySyntaxError(f"expected {' or '.join(what)} at position {where}, found {self.peek()!r}")
        return self.next()

    def variable(self) -> str:
        if self.kind() != "var":
            where = self.tokens[self.at][2] if self.at < len(self.tokens) else len(self.text)
            raise QuerySyntaxError(f"expected a variable at position {where}, found {self.peek()!r}")
        return self.next()[1:]


def _term(r: _Reader, prefixes: dict[str, str]) -> Term:
    kind, text = r.kind(), r.next()
    if kind == "var" or kind == "lit":
        return Term(text)
    if kind == "num":
        return Term(f'"{text}"')
    if kind == "iri":
        return Term(text[1:-1].removeprefix("urn:"))
    if kind == "word":
        if text == "a":
            return Term("type")
        head, colon, tail = text.partition(":")
        return Term(prefixes[head] + tail if colon and head in prefixes else text)
    raise QuerySyntaxError(f"expected a term at position {r.tokens[r.at - 1][2]}, found {text!r}")


def _path(r: _Reader, prefixes: dict[str, str]) -> Path:
    arms = [_sequence(r, prefixes)]
    while r.word("|"):
        arms.append(_sequence(r, prefixes))
    return arms[0] if len(arms) == 1 else Path("alt", tuple(arms))


def _sequence(r: _Reader, prefixes: dict[str, str]) -> Path:
    steps = [_step(r, prefixes)]
    while r.word("/"):
        steps.append(_step(r, prefixes))
    return steps[0] if len(steps) == 1 else Path("seq", tuple(steps))


def _step(r: _Reader, prefixes: dict[str, str]) -> Path:
    if r.word("^"):
        return Path("inv", (_step(r, prefixes),))
    if r.word("("):
        out = _path(r, prefixes)
        r.expect(")")
    else:
        out = Path("pred", (_term(r, prefixes).text,))
    for sign, kind in (("+", "plus"), ("*", "star"), ("?", "opt")):
        if r.word(sign):
            return Path(kind, (out,))
    return out


def _add(g: Group, r: _Reader, s: Term, path: Path, o: Term) -> None:
    """A path as patterns where it has no repetition, so that constants at its ends are bound in the scans."""
    if path.kind == "pred":
        g.patterns.append(Pattern(s, Term(path.parts[0]), o))
    elif path.closed and path.kind != "seq":
        g.paths.append((s, path, o))
    elif path.kind == "inv":
        _add(g, r, o, path.parts[0], s)
    elif path.kind == "seq":
        ends = [s, *(Term(f"?_path{next(r.fresh)}") for _ in path.parts[1:]), o]
        for a, step, b in zip(ends, path.parts, ends[1:]):
            _add(g, r, a, step, b)
    else:
        arms = []
        for part in path.parts:
            arm = Group()
            _add(arm, r, s, part, o)
            arms.append(arm)
        g.union.append(arms)


def _condition(r: _Reader, stop: str = ")") -> str:
    """SQL of a condition; variables are backquoted names of labels.

    It ends at the bracket that closes it, at the word AS, or with a single CALL.
    """
    parts: list[tuple[str, str]] = []
    calls: list[str] = []  # what each open bracket belongs to
    while True:
        kind, text = r.kind(), r.next()
        if text == "(":
            calls.append(parts[-1][1].upper() if parts and parts[-1][0] == "word" else "")
        elif text == ")":
            if not calls:
                break
            calls.pop()
            if stop == "CALL" and not calls:
                parts.append((kind, text))
                break
        elif stop == "AS" and not calls and text.upper() == "AS":
            break
        inside = any(c in TEXT for c in calls)
        parts.append(("text " + kind if inside and kind in ("var", "lit") else kind, text))
    out = []
    for i, (kind, text) in enumerate(parts):
        near = [parts[k][0] for j, k in ((i + 1, i + 2), (i - 1, i - 2)) if 0 <= min(j, k) and max(j, k) < len(parts) and parts[j][1] in (*COMPARED, "+", "-", "*", "/")]
        plain = "'" + text[1:-1].replace("'", "''") + "'"
        if kind == "var":
            out.append(number(f"`{text[1:]}`") if "num" in near or (near and stop == "AS") else f"`{text[1:]}`")
        elif kind == "text var":
            out.append(f"trim(BOTH '\"' FROM `{text[1:]}`)")
        elif kind == "text lit":
            out.append(plain)
        elif kind == "lit":
            out.append("'" + text.replace("'", "''") + "'")
        elif kind == "word" and text.upper() in TEXT:
            out.append(TEXT[text.upper()])
        elif kind == "word" and text.upper() == "BOUND":
            out.append("isnotnull")
        elif kind == "iri" or (kind == "word" and ":" in text):
            out.append("'" + text.strip("<>").removeprefix("urn:").replace("'", "''") + "'")
        else:
            out.append({"&&": "AND", "||": "OR", "!": "NOT"}.get(text, text))
    return " ".join(out)


def _aggregate(r: _Reader) -> tuple[str, str, bool]:
    """(function, variable or '', distinct) of an aggregate call."""
    name = r.next().upper()
    r.expect("(")
    distinct = r.word("DISTINCT")
    of = "" if r.word("*") else r.variable()
    r.expect(")")
    return name, of, distinct


def _values(r: _Reader, prefixes: dict[str, str]) -> tuple[list[str], list[tuple[str, ...]]]:
    several = r.word("(")
    names = [r.variable()]
    while several and r.kind() == "var":
        names.append(r.variable())
    if several:
        r.expect(")")
    r.expect("{")
    rows = []
    while not r.word("}"):
        if several:
            r.expect("(")
        rows.append(tuple(_term(r, prefixes).text for _ in names))
        if several:
            r.expect(")")
    return names, rows


def _group(r: _Reader, prefixes: dict[str, str]) -> Group:
    g = Group()
    r.expect("{")
    while r.peek() != "}":
        if r.word("OPTIONAL"):
            g.optional.append(_group(r, prefixes))
        elif r.word("MINUS"):
            g.minus.append(_group(r, prefixes))
        elif r.word("FILTER"):
            negated = r.word("NOT")
            if negated or r.peek().upper() == "EXISTS":
                r.expect("EXISTS")
                g.exists.append((not negated, _group(r, prefixes)))
            else:
                if r.kind() == "word":
                    g.filters.append(_condition(r, "CALL"))
                else:
                    r.expect("(")
                    g.filters.append(_condition(r))
        elif r.word("VALUES"):
            g.values.append(_values(r, prefixes))
        elif r.word("BIND"):
            r.expect("(")
            made = _condition(r, "AS")
            g.binds.append((made, r.variable()))
            r.expect(")")
        elif r.peek() == "{" and r.peek(1).upper() == "SELECT":
            r.next()
            g.subs.append(_select(r, prefixes))
            r.expect("}")
        elif r.peek() == "{":
            arms = [_group(r, prefixes)]
            while r.word("UNION"):
                arms.append(_group(r, prefixes))
            g.union.append(arms)
        else:
            _triples(g, r, prefixes)
        r.word(".")
    r.next()
    return g


def _triples(g: Group, r: _Reader, prefixes: dict[str, str]) -> None:
    """One subject with its predicates or paths, and their objects."""
    s = _term(r, prefixes)
    while True:
        by = _term(r, prefixes) if r.kind() == "var" else _path(r, prefixes)
        while True:
            o = _term(r, prefixes)
            if isinstance(by, Term):
                g.patterns.append(Pattern(s, by, o))
            else:
                _add(g, r, s, by, o)
            if not r.word(","):
                break
        if not r.word(";") or r.peek() in (".", "}"):
            break


def _tail(g: Group, r: _Reader) -> None:
    """GROUP BY, HAVING, ORDER BY, LIMIT and OFFSET."""
    if r.word("GROUP"):
        r.expect("BY")
        g.group_by.append(r.variable())
        while r.kind() == "var":
            g.group_by.append(r.variable())
    if r.word("HAVING"):
        r.expect("(")
        # aggregates inside become columns of their own
        begin, depth, tokens = r.at, 1, []
        while depth:
            if r.peek().upper() in AGGREGATES and r.peek(1) == "(":
                call = _aggregate(r)
                name = f"_having{len(g.aggregates)}"
                g.aggregates.append((*call, name))
                tokens.append(("word", f"`{name}`", 0))
            else:
                depth += {"(": 1, ")": -1}.get(r.peek(), 0)
                tokens.append((r.kind(), r.next(), 0))
        r.tokens[begin : r.at] = tokens
        r.at = begin
        g.having.append(_condition(r))
    if r.word("ORDER"):
        r.expect("BY")
        while r.kind() == "var" or r.peek().upper() in ("ASC", "DESC"):
            down = r.word("DESC")
            brackets = (down or r.word("ASC")) and r.expect("(")
            g.order.append((r.variable(), not down))
            if brackets:
                r.expect(")")
    while r.peek().upper() in ("LIMIT", "OFFSET"):
        if r.next().upper() == "LIMIT":
            g.limit = int(r.next())
        else:
            g.offset = int(r.next())


def _select(r: _Reader, prefixes: dict[str, str]) -> Group:
    r.expect("SELECT")
    distinct, names, made = r.word("DISTINCT"), [], []
    while r.kind() == "var" or r.peek() == "(":
        if r.word("("):
            call = _aggregate(r) if r.peek().upper() in AGGREGATES else None
            if call is None:
                raise QuerySyntaxError(f"expected an aggregate at position {r.tokens[r.at][2]}, found {r.peek()!r}")
            r.expect("AS")
            names.append(r.variable())
            r.expect(")")
            made.append((*call, names[-1]))
        else:
            names.append(r.variable())
    if not names:
        r.expect("*")
    r.word("WHERE")
    g = _group(r, prefixes)
    g.distinct, g.select, g.aggregates = distinct, names or g.variables, made
    _tail(g, r)
    return g


def parse_query(text: str) -> Group:
    """The query graph of a text, or a :class:`QuerySyntaxError` with the position."""
    r = _Reader(text)
    prefixes: dict[str, str] = {}
    while r.word("PREFIX"):
        name = r.next().rstrip(":")
        prefixes[name] = r.next()[1:-1].removeprefix("urn:")
    form = r.peek().upper()
    if form == "SELECT":
        g = _select(r, prefixes)
    elif r.word("ASK"):
        r.word("WHERE")
        g = _group(r, prefixes)
        g.form, g.select = "ask", g.variables
    elif r.word("CONSTRUCT"):
        template = _group(r, prefixes).patterns
        r.expect("WHERE")
        g = _group(r, prefixes)
        g.form, g.template = "construct", template
        g.select = list(dict.fromkeys(v for p in template for v in p.variables))
        _tail(g, r)
    elif r.word("DESCRIBE"):
        nodes = [_term(r, prefixes)]
        while r.peek() and r.peek().upper() != "WHERE" and r.peek() != "{":
            nodes.append(_term(r, prefixes))
        g = Group()
        if r.word("WHERE") or r.peek() == "{":
            g = _group(r, prefixes)
            _tail(g, r)
        g.form, g.described, g.select = "describe", nodes, [t.name for t in nodes if t.is_var]
    else:
        r.expect("SELECT", "ASK", "CONSTRUCT", "DESCRIBE")
    if r.peek():
        raise QuerySyntaxError(f"unexpected {r.peek()!r} at position {r.tokens[r.at][2]}")
    return g
