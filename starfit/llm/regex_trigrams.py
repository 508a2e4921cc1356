"""Boolean trigram queries derived from regular expressions.

The parsed expression is walked once. For each part the walk knows, as sets of strings in lower
case, all that the part can match (`whole`, if these are few), or else what its matches begin and end with, and a
query that every text with a match satisfies. Queries are alternatives of trigram sets: one alternative's trigrams must all
occur. Whatever the walk does not understand counts as any string, which only makes a query weaker, never wrong.

Trigrams are of UTF-8 bytes with A-Z in lower case, so one index serves rules of either case.
"""

from __future__ import annotations

import re
from dataclasses import dataclass
from re import _constants as op
from re import _parser as parser

Query = frozenset  # of alternatives, each a frozenset of trigrams
#: Every text satisfies it.
ALL: Query = frozenset([frozenset()])
#: Sets of strings and queries beyond these sizes are weakened.
STRINGS, LENGTH, ALTERNATIVES = 48, 24, 64


def code(three: bytes) -> int:
    return three[0] << 16 | three[1] << 8 | three[2]


def trigrams(s: bytes) -> frozenset:
    return frozenset(code(s[i : i + 3]) for i in range(len(s) - 2))


def least(query) -> Query:
    """Without alternatives that another one implies."""
    kept: list[frozenset] = []
    for x in sorted(set(query), key=len):
        if not any(k <= x for k in kept):
            kept.append(x)
    return frozenset(kept)


def either(a: Query, b: Query) -> Query:
    both = least(a | b)
    return both if len(both) <= ALTERNATIVES else ALL


def both_of(a: Query, b: Query) -> Query:
    if len(a) * len(b) > ALTERNATIVES:  # one of them alone is weaker and still right
        return min(a, b, key=lambda q: (q == ALL, len(q)))
    return least(x | y for x in a for y in b)


def of_strings(strings) -> Query:
    """One of these strings occurs."""
    return least(map(trigrams, strings)) if strings else ALL


@dataclass(frozen=True)
class Part:
    """whole: all strings it matches, or None; begins, ends: strings of which its matches begin or end with one."""

    whole: frozenset | None
    begins: frozenset
    ends: frozenset
    query: Query = ALL

    def needs(self) -> Query:
        return both_of(self.query, of_strings(self.whole) if self.whole is not None else both_of(of_strings(self.begins), of_strings(self.ends)))

    def opened(self) -> Part:
        """The same with `whole` forgotten, its trigrams kept as a query."""
        if self.whole is None:
            return self
        shorter = lambda f: frozenset(map(f, self.whole))
        return Part(None, shorter(lambda s: s[:2]), shorter(lambda s: s[-2:]), self.needs())


NONE = frozenset([b""])
EMPTY = Part(NONE, NONE, NONE)
ANY = Part(None, NONE, NONE)


def bounded(p: Part) -> Part:
    if p.whole is not None and (len(p.whole) > STRINGS or max(map(len, p.whole), default=0) > LENGTH):
        p = p.opened()
    if len(p.begins) > STRINGS:
        p = Part(p.whole, NONE, p.ends, p.query)
    if len(p.ends) > STRINGS:
        p = Part(p.whole, p.begins, NONE, p.query)
    return p


def joined(a, b) -> frozenset | None:
    return frozenset(x + y for x in a for y in b) if len(a) * len(b) <= STRINGS else None


def after(a: Part, b: Part) -> Part:
    """a, then b."""
    if a.whole is not None and b.whole is not None and (both := joined(a.whole, b.whole)) is not None and max(map(len, both), default=0) <= LENGTH:
        return Part(both, both, both, both_of(a.query, b.query))
    query = both_of(a.needs(), b.needs())
    seam = joined(a.whole if a.whole is not None else a.ends, b.whole if b.whole is not None else b.begins)
    if seam:
        query = both_of(query, of_strings(seam))
    begins = (joined(a.whole, b.whole if b.whole is not None else b.begins) or frozenset(s[:2] for s in a.whole)) if a.whole is not None else a.begins
    ends = (joined(a.whole if a.whole is not None else a.ends, b.whole) or frozenset(s[-2:] for s in b.whole)) if b.whole is not None else b.ends
    return bounded(Part(None, frozenset(s[:LENGTH] for s in begins), frozenset(s[-LENGTH:] for s in ends), query))


def alternatives(parts: list[Part]) -> Part:
    if all(p.whole is not None for p in parts):
        strings = frozenset().union(*(p.whole for p in parts))
        if len(strings) <= STRINGS:
            query = parts[0].query
            for p in parts[1:]:
                query = either(query, p.query)
            return bounded(Part(strings, strings, strings, query))
    query = parts[0].needs()
    for p in parts[1:]:
        query = either(query, p.needs())
    opened = [p.opened() for p in parts]
    return bounded(Part(None, frozenset().union(*(p.begins for p in opened)), frozenset().union(*(p.ends for p in opened)), query))


def of_set(members) -> Part:
    """A character of a set; its members if they are few."""
    found: set[bytes] = set()
    for kind, value in members:
        if kind is op.LITERAL:
            found.add(chr(value).encode().lower())
        elif kind is op.RANGE and value[1] - value[0] < 128:
            found |= {chr(c).encode().lower() for c in range(value[0], value[1] + 1)}
        else:
            return ANY
        if len(found) > 12:
            return ANY
    strings = frozenset(found)
    return Part(strings, strings, strings)


def repeated(low: int, high, body: Part) -> Part:
    if low == 0:
        if high == 1:
            return alternatives([EMPTY, body])
        return ANY
    out = body
    for _ in range(min(low, 4) - 1):
        out = after(out, body)
    if low <= 4 and high == low:
        return out
    # with more of the same between, it still begins and ends as the least number of them does
    return Part(None, out.begins, out.ends, out.needs())


def walk(tree) -> Part:
    out = EMPTY
    for kind, value in tree:
        if kind is op.LITERAL:
            one = frozenset([chr(value).encode().lower()])
            part = Part(one, one, one)
        elif kind is op.IN:
            part = of_set(value)
        elif kind is op.BRANCH:
            part = alternatives([walk(x) for x in value[1]])
        elif kind is op.SUBPATTERN:
            part = walk(value[3])
        elif kind is op.ATOMIC_GROUP:
            part = walk(value)
        elif kind in (op.MAX_REPEAT, op.MIN_REPEAT, op.POSSESSIVE_REPEAT):
            part = repeated(value[0], value[1], walk(value[2]))
        elif kind in (op.AT, op.ASSERT, op.ASSERT_NOT):
            part = EMPTY
        else:  # any character, a negated one, a reference to a group, a condition
            part = ANY
        out = after(out, part)
    return out


def derive(regex: str, flags: int = 0) -> list[set[int]]:
    """The query of a regular expression; an alternative without trigrams means that every text has to be scanned.
    So it is for expressions that ignore the case of other letters than A-Z, since the index does not."""
    tree = parser.parse(regex, flags)
    if tree.state.flags & re.IGNORECASE and not tree.state.flags & re.ASCII:
        return [set()]
    return [set(x) for x in sorted(walk(tree).needs(), key=sorted)]
