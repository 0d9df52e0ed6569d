"""Plain reference versions of the operators' contracts, for small fixtures."""

from __future__ import annotations

import hashlib
import re

PII = {
    "email": re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"),
    "ip": re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"),
    "card": re.compile(r"[0-9]([\x20-]?[0-9])+"),
    "phone": re.compile(r"\+[0-9][\x20().0-9-]+[0-9]"),
}


def luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(map(int, reversed(digits))):
        total += d if i % 2 == 0 else d * 2 - 9 * (d > 4)
    return total % 10 == 0


def pii_base(text: str) -> tuple[dict[str, int], str]:
    spans = []
    for k, (kind, pattern) in enumerate(PII.items()):
        for m in pattern.finditer(text):
            digits = re.sub("[^0-9]", "", m[0])
            ok = {
                "email": lambda: True,
                "ip": lambda: all(int(p) <= 255 for p in m[0].split(".")),
                "card": lambda: 12 <= len(digits) <= 19 and luhn(digits),
                "phone": lambda: 9 <= len(digits) <= 15,
            }[kind]()
            if ok:
                spans.append((m.start(), k, m.end(), kind))
    listed = ",".join(f"{kind}:{a}:{b}" for a, _, b, kind in sorted(spans))
    counts = {kind: sum(s[3] == kind for s in spans) for kind in PII}
    return counts, hashlib.sha256(listed.encode()).hexdigest()
