"""Strict spans by Python's own regular expressions, written apart from the operator."""

import math
import re

from ndv.llm.pii_train import luhn_ok

PLAIN = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def strict_spans(text):
    out = []
    for kind, pattern in PLAIN.items():
        for m in re.finditer(pattern, text):
            digits = re.sub("[^0-9]", "", m[0])
            if kind == "ip" and any(int(p) > 255 for p in m[0].split(".")):
                continue
            if kind == "card" and not (13 <= len(digits) <= 19 and luhn_ok(digits)):
                continue
            if kind == "phone" and not 9 <= len(digits) <= 15:
                continue
            out.append((kind, m.start(), m.end()))
    return out


def added_spans(text, fitted, loose, cues, cue_chars=24):
    """Proposals that the fitted trees select, apart from base spans; each compared with those it overlaps."""
    base = strict_spans(text)
    found = []
    for kind, pattern in PLAIN.items():
        found += [(kind, False, m) for m in re.finditer(pattern, text) if (kind, *m.span()) not in base]
        found += [(kind, True, m) for m in re.finditer(loose[kind], text)]
    free = [(k, is_loose, m) for k, is_loose, m in found if not any(a < m.end() and m.start() < b for _, a, b in base)]
    likely = set()
    for kind, is_loose, m in free:
        got, before = m[0], text[max(0, m.start() - cue_chars) : m.start()]
        digits = re.sub("[^0-9]", "", got)
        valid = {
            "email": lambda: True, "ip": lambda: all(int(x or 0) <= 255 for x in re.split("[^0-9]+", got)),
            "card": lambda: 13 <= len(digits) <= 19 and luhn_ok(digits), "phone": lambda: 9 <= len(digits) <= 15,
        }[kind]()
        f = {
            "kind": list(PLAIN).index(kind), "loose": is_loose, "digits": len(digits), "chars": len(got), "valid": valid,
            "left_joined": bool(re.fullmatch("[A-Za-z0-9_]", before[-1:])), "right_joined": bool(re.fullmatch("[A-Za-z0-9_]", text[m.end() : m.end() + 1])),
            "cue": bool(re.search(cues[kind], before.lower())), "signs": len(re.sub("[A-Za-z0-9 ]", "", got)), "distinct": len(set(digits)),
        }
        margin = fitted["start"]
        for tree in fitted["trees"]:
            while isinstance(tree, dict):
                tree = tree["yes"] if f[tree["feature"]] <= tree["at_most"] else tree["no"]
            margin += tree
        p = 1 / (1 + math.exp(-(margin * fitted["slope"] + fitted["shift"])))
        if p >= fitted["thresholds"][kind]:
            likely.add((kind, m.start(), m.end(), p))
    rank = lambda c: (-c[3], c[1] - c[2], c[1], c[0])
    best = [c for c in likely if not any(o[1] < c[2] and c[1] < o[2] and rank(o) < rank(c) for o in likely)]
    return sorted((k, a, b) for k, a, b, _ in best)
