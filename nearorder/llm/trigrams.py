"""Boolean trigram queries derived from regular expressions.

``trigram_query(pattern)`` gives a formula that every matching text satisfies, as a conjunction of clauses.  A clause is
a set of alternatives, of which one must hold; an alternative is a set of trigrams that must all occur.  Trigrams are
of the text with A-Z lower-cased, so one index serves patterns in either case.  A pattern without mandatory trigrams
has no clause and must scan fully.

Each node of the parsed pattern yields the set of strings that it can match, as long as that set is small, and clauses.
A concatenation crosses neighbouring sets; where a set is unknown or grows too large, what was gathered becomes a clause.
"""

from __future__ import annotations

import re._constants as sre
import re._parser as parser

Clause = frozenset[frozenset[str]]
#: The most strings in a set that is crossed further, and the most characters of a class that counts as known.
STRINGS, CLASS = 32, 3


def ascii_lower(s: str) -> str:
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in s)


def clause_of(strings: set[str]) -> set[Clause]:
    """What a text that holds one of the strings contains; nothing if one of them is too short for a trigram."""
    grams = {frozenset(s[k : k + 3] for k in range(len(s) - 2)) for s in strings}
    return {frozenset(g for g in grams if not any(h < g for h in grams))} if grams and all(grams) else set()


def _sequence(tree) -> tuple[set[str] | None, set[Clause]]:
    run, whole, clauses = {""}, True, set()
    for op, arg in tree:
        strings, more = _node(op, arg)
        clauses |= more
        if strings is not None and len(run) * len(strings) <= STRINGS:
            run = {a + b for a in run for b in strings}
            continue
        clauses |= clause_of(run)
        run, whole = strings if strings and len(strings) <= STRINGS else {""}, False
    return (run, clauses) if whole else (None, clauses | clause_of(run))


def _either(branches: list) -> tuple[set[str] | None, set[Clause]]:
    found = [_sequence(b) for b in branches]
    if all(s is not None for s, _ in found):
        return set().union(*(s for s, _ in found)), set()
    options: set[frozenset[str]] = set()
    for strings, clauses in found:
        clauses = clauses | (clause_of(strings) if strings is not None else set())
        if not clauses:
            return None, set()
        sure = frozenset().union(*(next(iter(c)) for c in clauses if len(c) == 1))
        options |= {sure} if sure else min(clauses, key=lambda c: (len(c), sorted(map(sorted, c))))
    return None, {frozenset(options)}


def _node(op, arg) -> tuple[set[str] | None, set[Clause]]:
    if op is sre.LITERAL:
        return {ascii_lower(chr(arg))}, set()
    if op is sre.IN:
        chars: set[str] = set()
        for kind, x in arg:
            if kind is sre.LITERAL:
                chars.add(ascii_lower(chr(x)))
            elif kind is sre.RANGE and x[1] - x[0] < CLASS:
                chars |= {ascii_lower(chr(c)) for c in range(x[0], x[1] + 1)}
            else:
                return None, set()
        return (chars, set()) if len(chars) <= 2 * CLASS else (None, set())
    if op is sre.SUBPATTERN:
        return _sequence(arg[3])
    if op is sre.BRANCH:
        return _either(arg[1])
    if op is sre.AT:
        return {""}, set()
    if op in (sre.MAX_REPEAT, sre.MIN_REPEAT):
        low, high, body = arg
        strings, clauses = _sequence(body)
        if (low, high) == (0, 1) and strings is not None:
            return strings | {""}, set()
        if low == 0:
            return None, set()
        if low == high and strings is not None and len(strings) ** low <= STRINGS:
            out = {""}
            for _ in range(low):
                out = {a + b for a in out for b in strings}
            return out, set()
        return None, clauses | (clause_of(strings) if strings is not None else set())
    return None, set()


def trigram_query(pattern: str) -> frozenset[Clause]:
    strings, clauses = _sequence(parser.parse(pattern))
    return frozenset(clauses | (clause_of(strings) if strings is not None else set()))
