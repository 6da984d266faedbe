"""Text form of slice queries: "c | p=12, s=3" groups by c where p is 12 and s is 3. Either side may be empty."""

from __future__ import annotations

import re

from .model import CubeSpec, SliceQuery

_TERM = re.compile(r"""\s*(\w+)\s*=\s*('(?:[^']|'')*'|null|[-+]?\d+(?:\.\d+)?|\w+)\s*(?:,|$)""", re.IGNORECASE)


def _value(text: str):
    if text.startswith("'"):
        return text[1:-1].replace("''", "'")
    if text.lower() == "null":
        return None
    try:
        return int(text)
    except ValueError:
        try:
            return float(text)
        except ValueError:
            return text


def parse(text: str, spec: CubeSpec) -> SliceQuery:
    group, _, fixed = text.partition("|")
    names = [x.strip() for x in group.split(",") if x.strip()]
    constants, at = {}, 0
    while at < len(fixed.rstrip()):
        m = _TERM.match(fixed, at)
        if not m:
            raise ValueError(f"can't read {fixed[at:].strip()!r}; a condition is name=value")
        constants[m[1]] = _value(m[2])
        at = m.end()
    return SliceQuery(spec.mask(names), spec.mask(list(constants)), constants)


def show(query: SliceQuery, spec: CubeSpec) -> str:
    group = ", ".join(n for i, n in enumerate(spec.names) if query.group_mask >> i & 1)
    quoted = lambda v: "null" if v is None else "'" + v.replace("'", "''") + "'" if isinstance(v, str) else str(v)
    return f"{group} | {', '.join(f'{n}={quoted(v)}' for n, v in query.constants.items())}".strip()
