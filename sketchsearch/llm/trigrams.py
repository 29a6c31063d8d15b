"""Boolean trigram queries of regular expressions.

For every part of an expression four facts are kept: the strings it can match, if
they are few (`exact`); else strings of which one begins and one ends every match
(`prefix`, `suffix`); and a query that every text with a match satisfies (`need`).
Parts are put together from left to right; where known strings meet, their joint
trigrams are required. Whatever cannot be bounded requires nothing.

A query is a trigram, ("and", queries), ("or", queries), or None for TRUE.
"""

from __future__ import annotations

import re
from dataclasses import dataclass
from itertools import product
from re import _constants as C
from re import _parser

Query = tuple | str | None
#: Larger sets of strings are cut down to what they begin and end with.
MOST_STRINGS = 32
LONGEST = 24


@dataclass(frozen=True)
class Facts:
    exact: frozenset | None
    prefix: frozenset
    suffix: frozenset
    need: Query

    @property
    def heads(self) -> frozenset:
        return self.exact if self.exact is not None else self.prefix

    @property
    def tails(self) -> frozenset:
        return self.exact if self.exact is not None else self.suffix


EMPTY = frozenset([""])
ANYTHING = Facts(None, EMPTY, EMPTY, None)
NOTHING_YET = Facts(EMPTY, EMPTY, EMPTY, None)


def both(a: Query, b: Query) -> Query:
    parts = sorted({p for q in (a, b) if q is not None for p in (q[1] if isinstance(q, tuple) and q[0] == "and" else (q,))}, key=str)
    return None if not parts else parts[0] if len(parts) == 1 else ("and", tuple(parts))


def either(queries: list[Query]) -> Query:
    if any(q is None for q in queries):
        return None
    parts = sorted({p for q in queries for p in (q[1] if isinstance(q, tuple) and q[0] == "or" else (q,))}, key=str)
    terms = {p: frozenset(p[1]) if isinstance(p, tuple) and p[0] == "and" else frozenset([p]) for p in parts}
    parts = [p for p in parts if not any(terms[o] < terms[p] for o in parts)]  # an option that asks for more than another adds nothing
    return parts[0] if len(parts) == 1 else ("or", tuple(parts))


def trigrams_of(strings: frozenset) -> Query:
    """What a text satisfies that holds one of these strings."""
    if not strings or any(len(s) < 3 for s in strings):
        return None
    out = []
    for s in sorted(strings):
        query = None
        for i in range(len(s) - 2):
            query = both(query, s[i : i + 3])
        out.append(query)
    return either(out)


def _fewer(strings: frozenset, cut) -> frozenset:
    """Strings cut shorter until they are few; cut(s, n) keeps n characters."""
    for n in (3, 2, 1):
        if len(strings) <= MOST_STRINGS:
            return strings
        strings = frozenset(cut(s, n) for s in strings)
    return strings if len(strings) <= MOST_STRINGS else EMPTY


def _bounded(f: Facts) -> Facts:
    """Facts with sets of bounded size; what is cut off an exact set is required before."""
    if f.exact is not None and len(f.exact) <= MOST_STRINGS and all(len(s) <= LONGEST for s in f.exact):
        return f
    need = both(f.need, trigrams_of(f.heads)) if f.exact is not None and len(f.exact) <= 4 * MOST_STRINGS else f.need
    heads = _fewer(frozenset(s[:LONGEST] for s in f.heads), lambda s, n: s[:n])
    tails = _fewer(frozenset(s[-LONGEST:] for s in f.tails), lambda s, n: s[-n:])
    return Facts(None, heads, tails, need)


def then(a: Facts, b: Facts) -> Facts:
    if a.exact is not None and b.exact is not None:
        if len(a.exact) * len(b.exact) <= 16 * MOST_STRINGS:
            return _bounded(Facts(frozenset(x + y for x, y in product(a.exact, b.exact)), EMPTY, EMPTY, both(a.need, b.need)))
        a = Facts(None, a.exact, a.exact, both(a.need, trigrams_of(a.exact)))
    need = both(both(a.need, b.need), None)
    joint = frozenset(x + y for x, y in product(a.tails, b.heads)) if len(a.tails) * len(b.heads) <= 16 * MOST_STRINGS else EMPTY
    need = both(need, trigrams_of(joint))
    heads = frozenset(x + y for x, y in product(a.exact, b.heads)) if a.exact is not None and len(a.exact) * len(b.heads) <= 16 * MOST_STRINGS else a.heads
    tails = frozenset(x + y for x, y in product(a.tails, b.exact)) if b.exact is not None and len(a.tails) * len(b.exact) <= 16 * MOST_STRINGS else b.tails
    return _bounded(Facts(None, heads, tails, need))


def one_of(options: list[Facts]) -> Facts:
    if all(o.exact is not None for o in options):
        return _bounded(Facts(frozenset().union(*(o.exact for o in options)), EMPTY, EMPTY, either([o.need for o in options])))
    need = either([both(o.need, trigrams_of(o.exact)) if o.exact is not None else o.need for o in options])
    return _bounded(Facts(None, frozenset().union(*(o.heads for o in options)), frozenset().union(*(o.tails for o in options)), need))


def _letters(items, folded: bool) -> frozenset | None:
    """The characters of a class, or None if they are many or not listed."""
    out: set[str] = set()
    for op, arg in items:
        if op is C.LITERAL:
            out.add(chr(arg))
        elif op is C.RANGE and arg[1] - arg[0] < 4 * MOST_STRINGS:
            out.update(chr(x) for x in range(arg[0], arg[1] + 1))
        else:
            return None
    out = {x.lower() for x in out} if folded else out
    return frozenset(out) if 0 < len(out) <= 8 else None


def _of(tree, folded: bool) -> Facts:
    out = NOTHING_YET
    for op, arg in tree:
        out = then(out, _node(op, arg, folded))
    return out


def _node(op, arg, folded: bool) -> Facts:
    if op is C.LITERAL:
        letter = chr(arg).lower() if folded else chr(arg)
        return Facts(frozenset([letter]), EMPTY, EMPTY, None)
    if op is C.IN:
        letters = _letters(arg, folded)
        return ANYTHING if letters is None else Facts(letters, EMPTY, EMPTY, None)
    if op is C.SUBPATTERN:
        return ANYTHING if arg[1] or arg[2] else _of(arg[3], folded)
    if op is C.ATOMIC_GROUP:
        return _of(arg, folded)
    if op is C.BRANCH:
        return one_of([_of(x, folded) for x in arg[1]])
    if op in (C.MAX_REPEAT, C.MIN_REPEAT, C.POSSESSIVE_REPEAT):
        least, most, inner = arg
        part = _of(inner, folded)
        out = NOTHING_YET
        for _ in range(min(least, LONGEST)):
            out = then(out, part)
        if least > LONGEST or most > least + 2:
            return then(out, ANYTHING)
        for _ in range(most - least):
            out = then(out, one_of([NOTHING_YET, part]))
        return out
    if op is C.AT or op in (C.ASSERT, C.ASSERT_NOT):
        return NOTHING_YET
    return ANYTHING


def query_of(pattern: str, folded: bool = False) -> Query:
    """The trigram query of an expression; None if some match has no mandatory trigram.

    folded: texts are looked up in lower case, and so are the trigrams.
    """
    tree = _parser.parse(pattern)
    if tree.state.flags & (re.IGNORECASE | re.VERBOSE):
        return None
    found = _of(tree, folded)
    if found.exact is not None:
        return both(found.need, trigrams_of(found.exact))
    return both(both(found.need, trigrams_of(found.prefix)), trigrams_of(found.suffix))


def leaves(query: Query) -> set[str]:
    return set() if query is None else {query} if isinstance(query, str) else set().union(*map(leaves, query[1]))


def holds(query: Query, text: str) -> bool:
    """Whether a text satisfies a query, for tests."""
    if query is None:
        return True
    if isinstance(query, str):
        return query in text
    return (all if query[0] == "and" else any)(holds(q, text) for q in query[1])
