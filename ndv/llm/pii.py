"""Personal data by candidate generation and gradient-boosted selection, in DataFrame expressions only.

Strict patterns give the base spans, which always stay. High-recall generators propose further, overlapping spans:
addresses with spelled-out signs, national telephone numbers in pairs or with long endings, card numbers with unusual
separators, network addresses of either kind, shortened ones too, and whatever a strict pattern met but its check rejected. Format and context features of
each proposal go through boosted trees, compiled to one expression from the fitted model file, and a calibrated
threshold for each kind selects. Of overlapping selected spans the likelier stays; what overlaps a base span goes.

Positions are code points, ends exclusive. A pattern's matches are placed by the lengths of the pieces between
them, and their surroundings come from these pieces, so that no position is searched twice. Running sums and maxima
over a text's spans are taken in blocks, which costs n to the power 1.5 at most for n spans. Selected proposals that
overlap form chains, within which each is compared with those it overlaps; chains of more than ``RUN`` are compared in
runs of that many, and what still overlaps an earlier one goes.

Defined results: a null or empty text has no spans; a span that occurs again is found again; rows are independent,
so ties and repeated rows need no rule; an empty table gives an empty result; ``find`` returns its own columns and
the text, ``redact`` all columns of the input with the text replaced.
"""

from __future__ import annotations

import json
from collections.abc import Callable
from functools import lru_cache, reduce
from pathlib import Path

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ndv.llm.common import cells_of, cut_out, prefixes

KINDS = ("email", "ip", "card", "phone")
MODEL = Path(__file__).with_name("pii_model.json")

# fixed values: the strict patterns. No part of them can take back what it has matched, except the telephone
# number's; a match begins where the last one ended or where no longer match could begin.
STRICT = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: High-recall generators.
LOOSE = {
    "email": r"[A-Za-z0-9._%+-]{1,64} ?(?:@|[(\[{] ?(?:at|AT) ?[)\]}]) ?[A-Za-z0-9-]{1,63}(?: ?(?:\.|[(\[{] ?(?:dot|DOT) ?[)\]}]) ?[A-Za-z0-9-]{1,63}){1,8}",
    "ip": r"(?:[0-9]{1,3}(?:\[\.\]|\(\.\))){3}[0-9]{1,3}|(?:[0-9A-Fa-f]{1,4}:){7}[0-9A-Fa-f]{1,4}|(?:[0-9A-Fa-f]{1,4}:){1,6}:(?:[0-9A-Fa-f]{1,4}(?::[0-9A-Fa-f]{1,4}){0,5})?",
    "card": r"[0-9]{4}(?:[./_][0-9]{4}){2}[./_][0-9]{1,7}",
    "phone": r"(?:\(?0?[0-9]{2,4}\)?[ ./-]?)[0-9]{3,4}[ ./-][0-9]{3,4}|00[1-9][ ().0-9-]{7,16}[0-9]|0[0-9](?:[ .-][0-9]{2}){4}|0[0-9]{2,4}[ /-][0-9]{6,9}",
}
#: What a text must hold before a generator is tried.
GATE = {"email": r"@|[(\[{] ?(?:at|AT) ?[)\]}]", "ip": r"[0-9A-Fa-f][.:\[(]", "card": r"[0-9]{4}[./_][0-9]", "phone": r"[0-9]{3}[ ./-][0-9]{3}|00[1-9]|0[0-9][ ./-][0-9]{2}"}
#: Words before a span that speak for its kind.
CUES = {"email": r"mail|write|contact|reach", "ip": r"\bip\b|host|server|address|login", "card": r"card|visa|pay|credit|debit", "phone": r"tel|phone|call|mobile|fax|number"}
CUE_CHARS = 24

#: Proposals that are compared with each other at most.
RUN = 256
FEATURES = ("kind", "loose", "digits", "chars", "valid", "left_joined", "right_joined", "cue", "signs", "distinct")
PIECES = "array<struct<gap:string,txt:string>>"
SPAN = "array<struct<start:int,end:int,txt:string,before:string,after:string>>"
PLACED = "array<struct<start:int,end:int>>"


def pieces_of(text: Column, pattern: str) -> Column:
    """The text before each match and the match; last what follows them all, without one."""
    gaps = F.split(text, pattern, -1)
    return F.zip_with(gaps, F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), lambda gap, hit: F.struct(gap.alias("gap"), hit.alias("txt")))


def located(pieces: Column) -> Column:
    """Matches with their places, the characters before and the one behind them."""
    text = lambda p: F.concat(p["gap"], F.coalesce(p["txt"], F.lit("")))
    begin = prefixes(pieces, lambda p: F.length(text(p)), F.lit(0), lambda a, b: a + b, "int")
    tail = lambda x: F.right(x, F.lit(CUE_CHARS))
    ahead = prefixes(pieces, lambda p: tail(text(p)), F.lit(""), lambda a, b: tail(F.concat(a, b)), "string")
    around = F.arrays_zip(pieces.alias("piece"), begin.alias("begin"), ahead.alias("ahead"), F.slice(pieces, F.lit(2), F.size(pieces)).alias("next"))

    def span(x: Column) -> Column:
        start = x["begin"] + F.length(x["piece"]["gap"])
        return F.struct(
            start.alias("start"),
            (start + F.length(x["piece"]["txt"])).alias("end"),
            x["piece"]["txt"].alias("txt"),
            tail(F.concat(x["ahead"], x["piece"]["gap"])).alias("before"),
            F.left(text(x["next"]), F.lit(1)).alias("after"),
        )

    none = F.array().cast(SPAN)
    return F.when(F.size(pieces) > 1, F.transform(F.slice(around, F.lit(1), F.size(pieces) - 1), span)).otherwise(none)


def digits_of(txt: Column) -> Column:
    return F.regexp_replace(txt, "[^0-9]", "")


def luhn(digits: Column) -> Column:
    """Whether the check digit of 13 to 19 digits is right."""
    size = F.length(digits)

    def worth(i: Column) -> Column:
        x = F.substring(digits, size - i + 1, F.lit(1)).cast("int")
        twice = x * 2
        return F.when(i % 2 == 1, x).when(twice > 9, twice - 9).otherwise(twice)

    total = F.aggregate(F.sequence(F.lit(1), size), F.lit(0), lambda acc, i: acc + worth(i))
    return F.when(size.between(13, 19), total % 10 == 0).otherwise(F.lit(False))


def parts_small(txt: Column) -> Column:
    """Whether all dotted parts are at most 255."""
    return F.forall(F.split(txt, r"[^0-9]+"), lambda p: F.ltrim(p, F.lit("0")).rlike(r"^(?:[0-9]{0,2}|1[0-9]{2}|2[0-4][0-9]|25[0-5])$"))


def valid(kind: str, txt: Column) -> Column:
    """The check of a kind's format."""
    if kind == "email":
        return F.lit(True)
    if kind == "ip":
        return parts_small(txt)
    if kind == "card":
        return luhn(digits_of(txt))
    return F.length(digits_of(txt)).between(9, 15)


def features(kind: str, loose: bool, c: Column) -> Column:
    """Struct of the features of a proposal, all of them doubles."""
    number = lambda x: x.cast("double")
    joined = r"^[A-Za-z0-9_]$"
    digits = digits_of(c["txt"])
    values = {
        "kind": F.lit(float(KINDS.index(kind))),
        "loose": F.lit(float(loose)),
        "digits": number(F.length(digits)),
        "chars": number(F.length(c["txt"])),
        "valid": number(valid(kind, c["txt"])),
        "left_joined": number(F.right(c["before"], F.lit(1)).rlike(joined)),
        "right_joined": number(c["after"].rlike(joined)),
        "cue": number(F.lower(c["before"]).rlike(CUES[kind])),
        "signs": number(F.length(F.regexp_replace(c["txt"], r"[A-Za-z0-9 ]", ""))),
        "distinct": number(F.length(F.concat_ws("", F.array_distinct(F.split(digits, ""))))),
    }
    return F.struct(*[values[name].alias(name) for name in FEATURES])


def passes(kind: str):
    return lambda c: valid(kind, c["txt"])


def proposal(kind: str, loose: bool):
    return lambda c: F.struct(
        F.lit(kind).alias("kind"),
        c["start"].alias("start"),
        c["end"].alias("end"),
        c["txt"].alias("txt"),
        features(kind, loose, c).alias("f"),
    )


def proposals(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id, text``, a column of base spans for each kind, and ``proposed``: (kind, start, end, f) of all others."""
    text = F.col("text")
    rows = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    gates = {"email": text.contains("@"), "ip": text.rlike(r"[0-9]\.[0-9]"), "card": text.rlike(r"[0-9][\x20-]?[0-9]"), "phone": text.contains("+")}
    none = F.array().cast(PIECES)
    rows = rows.select(
        "id",
        "text",
        *[F.when(gates[k], pieces_of(text, STRICT[k])).otherwise(none).alias(f"strict_{k}") for k in KINDS],
        *[F.when(text.rlike(GATE[k]), pieces_of(text, LOOSE[k])).otherwise(none).alias(f"freely_{k}") for k in KINDS],
    )
    rows = rows.select("id", "text", *[located(F.col(f"strict_{k}")).alias(f"met_{k}") for k in KINDS], *[located(F.col(f"freely_{k}")).alias(f"loose_{k}") for k in KINDS])
    rows = rows.select("*", *[F.filter(f"met_{k}", passes(k)).alias(k) for k in KINDS])
    failed = lambda k: F.filter(f"met_{k}", lambda c: ~passes(k)(c))
    candidates = [F.transform(failed(k), proposal(k, False)) for k in KINDS]
    candidates += [F.transform(f"loose_{k}", proposal(k, True)) for k in KINDS]
    plain = [F.transform(k, lambda c: F.struct(c["start"].alias("start"), c["end"].alias("end"), c["txt"].alias("txt"))).alias(k) for k in KINDS]
    return rows.select("id", "text", *plain, F.concat(*candidates).alias("proposed"))


def reach(items: Column) -> Column:
    """For each item of an array by ascending start, the largest end before it."""
    return prefixes(items, lambda c: c["end"], F.lit(0), lambda a, b: F.greatest(a, b), "int")


@lru_cache
def model(path: str = str(MODEL)) -> dict:
    return json.loads(Path(path).read_text())


def tree_value(tree: dict | float, f: Column) -> Column:
    if not isinstance(tree, dict):
        return F.lit(float(tree))
    test = f[tree["feature"]] <= F.lit(float(tree["at_most"]))
    return F.when(test, tree_value(tree["yes"], f)).otherwise(tree_value(tree["no"], f))


def probability(fitted: dict, f: Column) -> Column:
    """Calibrated probability that a proposal is personal data."""
    margin = reduce(lambda a, b: a + b, [tree_value(t, f) for t in fitted["trees"]], F.lit(float(fitted["start"])))
    return F.lit(1.0) / (F.lit(1.0) + F.exp(-(margin * F.lit(float(fitted["slope"])) + F.lit(float(fitted["shift"])))))


def find(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", fitted: dict | None = None) -> DataFrame:
    """``id_col, text``, the base spans of each kind in a column of its name, and ``added``: (kind, start, end, p)."""
    fitted = fitted or model()
    rows = proposals(docs, id_col, text_col)
    # a proposal is free if no base span that begins before its end reaches beyond its start: one sweep over both,
    # in which proposals stand at their ends
    empty = rows.schema["proposed"].dataType.elementType
    base = F.concat(*[F.transform(k, lambda c: F.struct(c["start"].alias("at"), F.lit(1).alias("order"), c["end"].alias("end"), F.lit(None).cast(empty).alias("c"))) for k in KINDS])
    asked = F.transform("proposed", lambda c: F.struct(c["end"].alias("at"), F.lit(0).alias("order"), F.lit(0).alias("end"), c.alias("c")))
    rows = rows.select("id", "text", *KINDS, F.array_sort(F.concat(base, asked)).alias("events"))
    rows = rows.select("id", "text", *KINDS, "events", reach(F.col("events")).alias("covered"))
    free = F.filter(F.arrays_zip("events", "covered"), lambda x: x["events"]["c"].isNotNull() & (x["covered"] <= x["events"]["c"]["start"]))
    scored = F.transform(free, lambda x: scored_span(fitted, x["events"]["c"]))
    limit = lambda c: reduce(lambda w, k: w.when(c["kind"] == k, F.lit(float(fitted["thresholds"][k]))), KINDS[1:], F.when(c["kind"] == KINDS[0], F.lit(float(fitted["thresholds"][KINDS[0]]))))
    rows = rows.select("id", "text", *KINDS, scored.alias("scored"))
    rows = rows.select("id", "text", *KINDS, F.array_sort(F.array_distinct(F.filter("scored", lambda c: c["p"] >= limit(c)))).alias("likely"))
    # chains of overlapping proposals, in runs
    rows = rows.select("*", reach(F.col("likely")).alias("covered"))
    # columns made above are not named within a lambda: the optimizer would put their making there
    first = F.filter(F.transform(F.arrays_zip("likely", "covered"), lambda x, i: F.when(x["covered"] <= x["likely"]["start"], i)), lambda i: i.isNotNull())
    rows = rows.select("id", "text", *KINDS, "likely", first.alias("first"))
    chains = F.transform("first", lambda i, k: F.slice("likely", i + 1, F.coalesce(F.get("first", k + 1), F.size("likely")) - i))
    runs = F.flatten(F.transform(chains, lambda x: F.transform(F.sequence(F.lit(0), F.floor((F.size(x) - 1) / RUN).cast("int")), lambda j: F.slice(x, j * RUN + 1, RUN))))
    ahead = lambda o, c: (o["p"] > c["p"]) | ((o["p"] == c["p"]) & ((o["end"] - o["start"] > c["end"] - c["start"]) | ((o["end"] - o["start"] == c["end"] - c["start"]) & ((o["start"] < c["start"]) | ((o["start"] == c["start"]) & (o["kind"] < c["kind"]))))))
    best = lambda run: F.filter(run, lambda c: ~F.exists(run, lambda o: (o["start"] < c["end"]) & (c["start"] < o["end"]) & ahead(o, c)))
    rows = rows.select("id", "text", *KINDS, F.when(F.size("likely") > 0, F.flatten(F.transform(runs, best))).otherwise(F.col("likely")).alias("best"))
    rows = rows.select("*", reach(F.col("best")).alias("covered"))
    added = F.filter(F.arrays_zip("best", "covered"), lambda x: x["covered"] <= x["best"]["start"])
    added = F.transform(added, lambda x: F.struct(*[x["best"][f].alias(f) for f in ("kind", "start", "end", "p")]))
    return rows.select(F.col("id").alias(id_col), "text", *KINDS, F.array_sort(added).alias("added"))


def scored_span(fitted: dict, c: Column) -> Column:
    return F.struct(c["start"].alias("start"), c["end"].alias("end"), c["kind"].alias("kind"), probability(fitted, c["f"]).alias("p"))


def written(kind: str, spans: Column) -> Column:
    """Strings kind:start:end in the order of their starts."""
    return F.transform(spans, lambda c: F.concat_ws(":", F.lit(kind), c["start"].cast("string"), c["end"].cast("string")))


def all_spans(kind: str) -> Column:
    """Base and added spans of a kind, by start, from the columns that ``find`` returns."""
    pair = lambda c: F.struct(c["start"].alias("start"), c["end"].alias("end"))
    return F.array_sort(F.concat(F.transform(kind, pair), F.transform(F.filter("added", lambda c: c["kind"] == kind), pair)))


def redact(docs: DataFrame, text_col: str = "text", fitted: dict | None = None) -> DataFrame:
    """All columns of ``docs``, each span of the text replaced by its kind in brackets; spans that touch become one."""
    names = docs.columns
    packed = docs.select(F.struct(*[F.col(f"`{c}`") for c in names]).alias("row"), F.col(text_col).alias("text"))
    found = find(packed.withColumnRenamed("row", "rowid"), "rowid", "text", fitted)
    tag = lambda k: lambda c: F.struct(c["start"].alias("start"), c["end"].alias("end"), F.lit(k.upper()).alias("kind"))
    tagged = F.array_sort(F.concat(*[F.transform(all_spans(k), tag(k)) for k in KINDS]))
    found = found.select("rowid", "text", tagged.alias("spans"))
    # the text in blocks, so that no piece is sought from the text's start
    cells = F.when(F.size("spans") > 0, cells_of(F.col("text")))
    found = found.select("rowid", "spans", cells.alias("cells"), reach(F.col("spans")).alias("covered"), F.length("text").alias("size"))
    between = lambda begin, end: cut_out(F.col("cells"), begin, end)

    def fresh(x: Column) -> Column:
        s = x["spans"]
        return F.when(x["covered"] <= s["start"], F.concat(between(x["covered"], s["start"]), F.lit("["), s["kind"], F.lit("]"))).otherwise(F.lit(""))

    rest = between(F.array_max(F.transform("spans", lambda s: s["end"])), F.col("size"))
    clean = F.when(F.size("spans") == 0, F.col("rowid")[text_col]).otherwise(F.concat(F.array_join(F.transform(F.arrays_zip("spans", "covered"), fresh), ""), rest))
    done = found.select("rowid", clean.alias("clean"))
    return done.select(*[F.col("clean").alias(c) if c == text_col else F.col("rowid")[c].alias(c) for c in names])
