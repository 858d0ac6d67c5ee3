"""Fits the boosted trees of ``pii`` on a bounded, seeded set of made-up sentences and writes the model file.

Run as ``python -m ndv.llm.pii_train``. The proposals and features come from the same expressions as in use. A
third of the sentences is kept for calibration: a logistic curve over the trees' margins, and for each kind the
least threshold at which at least ``PRECISION`` of the selected proposals are right.
"""

from __future__ import annotations

import json
import random
import sys

import numpy as np

SENTENCES = 6000
TREES = 24
DEPTH = 3
RATE = 0.3
PRECISION = 0.98
SEED = 11


def made_up(rng: random.Random) -> tuple[str, str | None]:
    """A sentence and the personal string in it, if any."""
    d = lambda n: "".join(rng.choice("0123456789") for _ in range(n))
    w = lambda: "".join(rng.choice("etaoinshr") for _ in range(rng.randint(2, 8)))
    part = lambda: str(rng.randint(0, 255))
    at, dot = rng.choice([("(at)", "(dot)"), ("[at]", "[dot]"), ("(at)", "."), ("{at}", "{dot}")])
    gap, pair = rng.choice(["", " "]), rng.choice(" .-")
    hexes = ":".join(f"{rng.randint(0, 65535):x}" for _ in range(8))
    body = d(15)
    check = next(c for c in "0123456789" if luhn_ok(body + c))
    card = body + check
    wrong = body + str((int(check) + rng.randint(1, 9)) % 10)
    sep = rng.choice("./_")
    cut = lambda x: sep.join(x[i : i + 4] for i in range(0, 16, 4))
    good = [
        (f"{w()}{gap}{at}{gap}{w()}{gap}{dot}{gap}{w()}", "mail "),
        (hexes, "host "), ("[.]".join(part() for _ in range(4)), "ip "), (cut(card), "card "),
        (f"({d(3)}) {rng.randint(200, 999)}-{d(4)}", "phone "), (f"0{rng.randint(100, 999)} {d(3)}-{d(4)}", "tel "),
        (f"00{rng.randint(1, 99)} {d(3)} {d(3)} {d(4)}", "call "),
        (f"0{rng.randint(1, 9)}" + "".join(pair + d(2) for _ in range(4)), "tel "), (f"0{d(rng.randint(2, 3))}{rng.choice(' /-')}{d(rng.randint(6, 8))}", "phone "),
        (":".join(f"{rng.randint(0, 65535):x}" for _ in range(rng.randint(1, 4))) + "::" + ":".join(f"{rng.randint(0, 65535):x}" for _ in range(rng.randint(1, 3))), "host "),
    ]
    bad = [
        cut(wrong), d(16) if rng.random() < 0.3 else wrong, ".".join(str(rng.randint(256, 999)) for _ in range(4)),
        f"+{d(rng.randint(3, 7))}", f"+{d(17)}", f"{d(3)} {d(3)} {d(3)}", f"{d(4)}-{d(4)}", f"{d(3)}/{d(4)}-{d(4)}{w()}",
        f"{rng.randint(1900, 2030)}-{d(4)} {d(3)}", f"{w()}{d(3)}-{d(3)}-{d(4)}{w()}", f"{d(5)}.{d(3)}.{d(4)}",
        f"{w()}::{w()}", f"{d(2)}::{d(2)} {w()}"[: rng.randint(4, 9)], f"{d(2)} {d(2)} {d(2)} {d(2)} {d(2)}"[1:], f"{rng.randint(1, 9)}{d(3)} {d(7)}",
        f"{w()} at {w()} dot {w()}", f"{w()} @ {w()} . {w()}", f"{d(3)}.{d(3)} {d(3)}",
    ]
    if rng.random() < 0.5:
        text, cue = rng.choice(good)
        return f"{w()} {w()} {cue if rng.random() < 0.6 else ''}{text} {w()}", text
    cue = rng.choice(["mail ", "ip ", "card ", "phone "]) if rng.random() < 0.15 else ""
    return f"{w()} {w()} {cue}{rng.choice(bad)} {w()}", None


def luhn_ok(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        x = int(c) * (1 + i % 2)
        total += x - 9 if x > 9 else x
    return total % 10 == 0


def fit_tree(x: np.ndarray, gradient: np.ndarray, weight: np.ndarray, names: tuple[str, ...], depth: int) -> dict | float:
    """Regression tree on the logistic loss; splits and leaves by second-order gain."""
    leaf = lambda m: float(round(RATE * gradient[m].sum() / (weight[m].sum() + 1.0), 6))
    gain_of = lambda m: gradient[m].sum() ** 2 / (weight[m].sum() + 1.0)
    every = np.ones(len(x), bool)

    def grow(rows: np.ndarray, left: int) -> dict | float:
        best = (1e-6, None)
        if left and rows.sum() >= 20:
            for j in range(x.shape[1]):
                values = np.unique(x[rows, j])
                for at in (values[:-1] + values[1:]) / 2 if len(values) < 40 else np.quantile(values, np.linspace(0.03, 0.97, 30)):
                    yes = rows & (x[:, j] <= at)
                    if 5 <= yes.sum() <= rows.sum() - 5:
                        gain = gain_of(yes) + gain_of(rows & ~yes) - gain_of(rows)
                        if gain > best[0]:
                            best = (gain, (j, float(at)))
        if best[1] is None:
            return leaf(rows)
        j, at = best[1]
        yes = rows & (x[:, j] <= at)
        return {"feature": names[j], "at_most": at, "yes": grow(yes, left - 1), "no": grow(rows & ~yes, left - 1)}

    return grow(every, depth)


def apply_tree(tree: dict | float, x: np.ndarray, names: tuple[str, ...]) -> np.ndarray:
    if not isinstance(tree, dict):
        return np.full(len(x), tree)
    test = x[:, names.index(tree["feature"])] <= tree["at_most"]
    return np.where(test, apply_tree(tree["yes"], x, names), apply_tree(tree["no"], x, names))


def fit(x: np.ndarray, y: np.ndarray, kinds: np.ndarray, names: tuple[str, ...], kind_names: tuple[str, ...], seed: int = SEED) -> dict:
    """The model file's content: trees, calibration and thresholds."""
    held = np.random.default_rng(seed).random(len(x)) < 1 / 3
    learn = ~held
    start = float(np.log((y[learn].mean() + 1e-3) / (1 - y[learn].mean() + 1e-3)))
    margin, trees = np.full(len(x), start), []
    for _ in range(TREES):
        p = 1 / (1 + np.exp(-margin[learn]))
        trees.append(fit_tree(x[learn], y[learn] - p, p * (1 - p), names, DEPTH))
        margin += apply_tree(trees[-1], x, names)
    slope, shift = 1.0, 0.0
    for _ in range(200):  # logistic calibration on the sentences kept aside
        p = 1 / (1 + np.exp(-(slope * margin[held] + shift)))
        slope += 0.05 * np.mean((y[held] - p) * margin[held]) - 0.0005 * (slope - 1)
        shift += 0.05 * np.mean(y[held] - p)
    p = 1 / (1 + np.exp(-(slope * margin + shift)))
    thresholds = {}
    for j, kind in enumerate(kind_names):
        own = held & (kinds == j)
        good = [t for t in np.linspace(0.5, 0.99, 50) if not (own & (p >= t)).any() or y[own & (p >= t)].mean() >= PRECISION]
        thresholds[kind] = round(float(good[0]) if good else 1.01, 4)
    chosen = held & (p >= np.array([thresholds[kind_names[int(j)]] for j in kinds]))
    return {
        "start": start, "trees": trees, "slope": round(slope, 6), "shift": round(shift, 6), "thresholds": thresholds,
        "held_out": {"rows": int(held.sum()), "precision": round(float(y[chosen].mean()), 4), "recall": round(float(y[held & (p >= 0) & chosen].sum() / y[held].sum()), 4)},
    }


def training_rows(spark, sentences: int = SENTENCES, seed: int = SEED):
    from ndv.llm import pii

    rng = random.Random(seed)
    made = [made_up(rng) for _ in range(sentences)]
    docs = spark.createDataFrame([(i, t) for i, (t, _) in enumerate(made)], "doc_id long, text string")
    rows = pii.proposals(docs).selectExpr("id", "explode(proposed) AS c").select("id", "c.*").orderBy("id", "start", "end", "kind", "f.loose").collect()
    x = np.array([list(r["f"]) for r in rows])
    y = np.array([float(made[r["id"]][1] is not None and r["txt"].strip() == made[r["id"]][1]) for r in rows])
    return x, y, x[:, 0], pii.FEATURES, pii.KINDS


def main() -> None:
    from pyspark.sql import SparkSession

    from ndv.llm import pii

    spark = SparkSession.builder.master("local[4]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "4").getOrCreate()
    fitted = fit(*training_rows(spark))
    pii.MODEL.write_text(json.dumps(fitted, indent=1) + "\n")
    print(fitted["thresholds"], fitted["held_out"], file=sys.stderr)


if __name__ == "__main__":
    main()
