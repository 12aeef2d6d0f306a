"""Targets after ordinary SQL, in any order: WITHIN 5 PERCENT, RECALL 75, PRECISION 90, CONFIDENCE 95, SPEND 2.50."""

from __future__ import annotations

import re
from dataclasses import dataclass
from decimal import Decimal


class TargetError(ValueError):
    pass


@dataclass(frozen=True)
class Targets:
    error: float | None = None
    recall: float | None = None
    precision: float | None = None
    confidence: float = 0.95
    spend: Decimal | None = None

    @property
    def approximate(self) -> bool:
        return self.error is not None or self.recall is not None or self.precision is not None


_WORDS = re.compile(r"""('(?:[^']|'')*'|"(?:[^"]|"")*"|`[^`]*`|--[^\n]*|/\*.*?\*/)|([A-Za-z_]\w*|\d+(?:\.\d+)?|[^\s\w])""", re.S)


def tokens(text: str) -> list[tuple[int, int, str]]:
    """(start, end, token), quoted parts as one token and comments left out."""
    return [(m.start(), m.end(), m[0]) for m in _WORDS.finditer(text) if not (m[1] and m[1][:2] in ("--", "/*"))]


def split_targets(text: str) -> tuple[str, Targets]:
    """(SQL, targets): takes target phrases off the end of the text."""
    toks = [t for t in tokens(text) if t[2] != ";"]
    found: dict[str, str] = {}
    end = len(toks)

    def put(key: str, value: str) -> None:
        if key in found:
            raise TargetError(f"{key} is given twice")
        found[key] = value

    while end >= 2:
        last = [t[2].upper() for t in toks[max(0, end - 3) : end]]
        if len(last) == 3 and last[0] == "WITHIN" and last[2] == "PERCENT" and _number(last[1]):
            put("WITHIN", last[1])
            end -= 3
        elif last[-2] in ("RECALL", "PRECISION", "CONFIDENCE", "SPEND") and _number(last[-1]):
            put(last[-2], last[-1])
            end -= 2
        else:
            break
    if not end:
        raise TargetError("there is no query before the targets")
    share = lambda k: float(found[k]) / 100 if k in found else None
    for k in ("RECALL", "PRECISION", "CONFIDENCE", "WITHIN"):
        if k in found and not 0 < float(found[k]) <= 100:
            raise TargetError(f"{k} is a percentage above 0")
    if sum(k in found for k in ("WITHIN", "RECALL", "PRECISION")) > 1:
        raise TargetError("give one of WITHIN, RECALL and PRECISION")
    sql = text[: toks[end - 1][1]]
    return sql, Targets(share("WITHIN"), share("RECALL"), share("PRECISION"), share("CONFIDENCE") or 0.95, Decimal(found["SPEND"]) if "SPEND" in found else None)


def _number(s: str) -> bool:
    return re.fullmatch(r"\d+(\.\d+)?", s) is not None
