"""A step's value test in plain Python, as the columns of the DataFrame plans make it."""

from __future__ import annotations

import re
from functools import lru_cache

from ..query.tree import Pred


@lru_cache(maxsize=256)
def like_pattern(like: str) -> re.Pattern[str]:
    """SQL's LIKE as a pattern: % is any text, _ any character, a backslash takes the next character as it is."""
    out, at = [], 0
    while at < len(like):
        c = like[at]
        if c == "\\" and at + 1 < len(like):
            at += 1
            out.append(re.escape(like[at]))
        else:
            out.append(".*" if c == "%" else "." if c == "_" else re.escape(c))
        at += 1
    return re.compile("".join(out), re.S)


def passes(pred: Pred | None, value: str | None, number: float | None) -> bool:
    """Numbers are compared with the element's number, strings with its value; what it lacks passes no test."""
    if pred is None:
        return True
    op, want = pred.op, pred.value
    several = op in ("in", "between")
    numeric = all(isinstance(v, (int, float)) for v in want) if several else isinstance(want, (int, float))
    have = number if numeric else value
    if have is None:
        return False
    if op == "like":
        return like_pattern(want).fullmatch(have) is not None
    if op == "rlike":
        return re.search(want, have) is not None
    if op == "in":
        return have in want
    if op == "between":
        return want[0] <= have <= want[1]
    return {"=": have == want, "!=": have != want}[op] if op in ("=", "!=") else {"<": have < want, "<=": have <= want, ">": have > want, ">=": have >= want}[op]
