"""Personal data by candidates and gradient boosting, by DataFrame functions only.

Generators of high recall propose spans, which may overlap: the base kinds (email, ip, card,
phone) and freer forms (spelled-out emails, local phone numbers, national ids, account
numbers, IPv6 addresses). Each candidate gets features of its format and of the text around
it; boosted trees, written out as one column expression, score it, and a threshold for each
kind, set for precision on held-out examples, selects what is redacted. Base candidates that
pass their check always stay.

The trees are grown on the driver from a fixed number of generated examples (EXAMPLES for
each kind and class), whose features come from the same expressions.

Spans are in code points, end exclusive. A null or empty text has none. Positions come from
the text between matches, so every match of a text of any length is found. Rows are
independent; repeated rows agree.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from subrange.llm import common as C
from subrange.llm.quality import let

#: Base patterns, possessive where nothing that follows could take a character back. A run of
#: the leading class is tried from its start only (or from the end of the match before): what
#: fails there fails from any later character of the run, so a text is scanned once.
EMAIL = r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++"
CARD = r"[0-9](?:[\x20-]?[0-9])++"
PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"
SPELLED = r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++\x20?(?:\(at\)|\[at\]|\x20at\x20)\x20?[A-Za-z0-9-]++(?:\x20?(?:\(dot\)|\[dot\]|\x20dot\x20|\.)\x20?[A-Za-z0-9-]++)++"
LOCAL = r"\(?[0-9]{3}\)?[\x20.-][0-9]{3}[\x20.-][0-9]{4}"
NATIONAL = r"[0-9]{3}-[0-9]{2}-[0-9]{4}"
ACCOUNT = r"[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){3,7}(?:\x20?[A-Z0-9]{1,3})?"
IP6 = r"(?:[0-9A-Fa-f]{1,4}:){7}[0-9A-Fa-f]{1,4}"

KINDS = ("email", "ip", "card", "phone", "email_spelled", "phone_local", "national_id", "account", "ip6")
BASE = 4
PATTERNS = dict(zip(KINDS, (EMAIL, IP, CARD, PHONE, SPELLED, LOCAL, NATIONAL, ACCOUNT, IP6), strict=True))
#: A text without this has no candidate of the kind.
NEEDS = {
    "email": r"@[A-Za-z0-9-]", "ip": r"[0-9]\.[0-9]+\.[0-9]", "card": r"[0-9](?:[\x20-]?[0-9]){11}", "phone": r"\+[0-9]",
    "email_spelled": r"[(\[]at[)\]]|\x20at\x20[A-Za-z0-9-]+\x20?(?:\(dot\)|\[dot\]|\x20dot\x20|\.)", "phone_local": r"[0-9]{3}[\x20.-][0-9]{4}",
    "national_id": r"-[0-9]{2}-[0-9]{4}", "account": r"[A-Z]{2}[0-9]{2}\x20?[A-Z0-9]{4}", "ip6": r"(?:[0-9A-Fa-f]{1,4}:){7}",
}
CUES = r"(?i)(mail|phone|tel|call|mobile|cell|contact|reach|fax|text|card|visa|account|iban|bank|ssn|social|passport|address|host|login|write to|id)[^A-Za-z]*\w{0,6}[^A-Za-z]*$"
AGAINST = r"(?i)(order|part|lot|version|release|invoice|ref|case|serial|model|no|sku|isbn|batch|item)[.:#\x20]*$"
PART = r"0*(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])"
FEATURES = ("kind", "cue", "against", "digits", "length", "glued", "separators", "mixed", "luhn", "upper", "valid")
SPAN = "array<struct<kind:int,start:int,end:int,s:string,before:string,after:string>>"
#: Matches whose places are found in one go; the list of a block is copied for each of its matches.
BLOCK = 256


def _matches(text: Column, kind: str) -> Column:
    """array<struct<kind, start, end, s, before, after>> of the leftmost matches of a kind."""
    pattern = PATTERNS[kind]
    none = F.array().cast(SPAN)
    hits, gaps = F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), F.split(text, pattern, -1)

    def placed(x: Column) -> Column:
        def step(acc: Column, i: Column) -> Column:
            s, gap = F.get(x["hits"], i), F.get(x["gaps"], i)
            begin = acc["at"] + F.length(gap)
            one = F.struct(F.lit(KINDS.index(kind)).alias("kind"), begin.alias("start"), (begin + F.length(s)).alias("end"), s.alias("s"), F.right(gap, F.lit(28)).alias("before"), F.left(F.get(x["gaps"], i + 1), F.lit(2)).alias("after"))
            return F.struct((begin + F.length(s)).alias("at"), F.concat(acc["out"], F.array(one)).alias("out"))

        def block(acc: Column, i: Column) -> Column:
            within = F.sequence(i, F.least(i + BLOCK, n) - 1)
            done = F.aggregate(within, F.struct(acc["at"].alias("at"), none.alias("out")), step)
            return let(done, lambda d: F.struct(d["at"].alias("at"), F.concat(acc["out"], F.array(d["out"])).alias("out")))

        n = F.size(x["hits"])
        first = F.struct(F.lit(0).alias("at"), F.array().cast(f"array<{SPAN}>").alias("out"))
        blocks = F.aggregate(F.sequence(F.lit(0), F.greatest(n - 1, F.lit(0)), F.lit(BLOCK)), first, block)
        return F.when(n == 0, none).otherwise(F.flatten(blocks["out"]))

    found = let(F.struct(hits.alias("hits"), gaps.alias("gaps")), placed)
    return F.coalesce(F.when(text.rlike(NEEDS[kind]), found), none)


def _digits(s: Column) -> Column:
    return F.regexp_replace(s, r"[^0-9]", "")


def luhn(digits: Column) -> Column:
    """Whether the digits' checksum holds."""
    n = F.length(digits)

    def add(total: Column, i: Column) -> Column:
        d = F.substr(digits, n - i, F.lit(1)).cast("int")
        twice = d * 2 - F.when(d > 4, 9).otherwise(0)
        return total + F.when(i % 2 == 1, twice).otherwise(d)

    return F.when(n == 0, F.lit(False)).otherwise(F.aggregate(F.sequence(F.lit(0), F.greatest(n - 1, F.lit(0))), F.lit(0), add) % 10 == 0)


def base_holds(c: Column) -> Column:
    """The check of a base candidate; false for the other kinds."""
    n = F.length(_digits(c["s"]))
    ip = c["s"].rlike(rf"^{PART}(?:\.{PART}){{3}}$")
    card = F.when(n.between(12, 19), luhn(_digits(c["s"]))).otherwise(F.lit(False))
    return F.when(c["kind"] == 0, F.lit(True)).when(c["kind"] == 1, ip).when(c["kind"] == 2, card).when(c["kind"] == 3, n.between(9, 15)).otherwise(F.lit(False))


def _valid(c: Column) -> Column:
    """Whether a candidate's form obeys the rules of its kind beyond its pattern."""
    forms = {
        "email": r"\.[A-Za-z]{2,}$", "email_spelled": r"(?:\(dot\)|\[dot\]|\x20dot\x20)\x20?[A-Za-z]{2,6}$|\S\.[a-z]{2,4}$", "phone_local": r"^\(?[2-9][0-9]{2}\)?[\x20.-][2-9]",
        "national_id": r"^(?!000|666|9)[0-9]{3}-(?!00)[0-9]{2}-(?!0000)", "account": r"^[A-Z]{2}[0-9]{2}\x20?(?:[A-Z]{4}|[0-9]{4})", "ip6": r"(?i)[a-f]",
    }
    out = base_holds(c)
    for kind, form in forms.items():
        out = F.when(c["kind"] == KINDS.index(kind), c["s"].rlike(form)).otherwise(out)
    return out


def candidate_features(c: Column) -> Column:
    n = F.length(_digits(c["s"]))
    seps = F.regexp_replace(c["s"], r"[A-Za-z0-9]", "")
    glued = c["before"].rlike(r"[A-Za-z0-9._/@-]$").cast("int") + c["after"].rlike(r"^[A-Za-z0-9@]|^[._/-][A-Za-z0-9]").cast("int")
    values = (
        c["kind"], c["before"].rlike(CUES).cast("int"), c["before"].rlike(AGAINST).cast("int"), n, F.length(c["s"]), glued, F.length(seps),
        F.size(F.array_distinct(F.split(seps, ""))), F.when(n.between(12, 19), luhn(_digits(c["s"]))).otherwise(F.lit(False)).cast("int"), F.length(F.regexp_replace(c["s"], r"[^A-Z]", "")), _valid(c).cast("int"),
    )
    return F.struct(*[v.cast("int").alias(f) for f, v in zip(FEATURES, values, strict=True)])


# -- boosting ---------------------------------------------------------------------------

#: Generated examples of each kind and class; the model's only input, so its size is fixed.
EXAMPLES = 240


def examples(seed: int = 12345, each: int = EXAMPLES) -> list[tuple[str, int, int]]:
    """(text, kind, whether the kind's span in it is personal data), from a fixed rule.

    Both classes stand in sentences of the same invented words, two fifths without a phrase in
    front. Most of the other personal ones follow a phrase that introduces them, most of the
    others one of things, and one in eighteen the wrong one. So no phrase decides by itself,
    and what is glued to other text or breaks the rules of its kind counts too.
    """
    state = seed

    def pick(n: int) -> int:
        nonlocal state
        state = (state * 6364136223846793005 + 1442695040888963407) % (1 << 64)
        return (state >> 33) % n

    def digits(n: int, first: int = 0) -> str:
        return "".join(str(first + pick(10 - first) if i == 0 else pick(10)) for i in range(n))

    def word() -> str:
        return "".join("aeioulnrstmdk"[pick(13)] for _ in range(3 + pick(6)))

    def card(good: bool) -> str:
        body = [4 + pick(2), *(pick(10) for _ in range(14))]
        total = sum(sum(divmod(2 * d, 10)) if i % 2 == 0 else d for i, d in enumerate(body))
        last = (-total) % 10
        number = "".join(map(str, [*body, last if good else (last + 1 + pick(9)) % 10]))
        return " ".join(number[i : i + 4] for i in range(0, 16, 4)) if pick(2) else number

    def octets(most: int) -> str:
        return ".".join(str(pick(most)) for _ in range(4))

    def spelled(good: bool) -> str:
        if not good:
            return f"{word()} at {word()}. {word().capitalize()}"
        at, dot = ((" (at) ", " (dot) "), (" at ", " dot "), ("[at]", "."), (" [at] ", " [dot] "))[pick(4)]
        return f"{word()}{at}{word()}{dot}{('com', 'org', 'net', 'info')[pick(4)]}"

    def local(good: bool) -> str:
        a, b, c = digits(3, 2) if good or pick(4) == 0 else f"{pick(2)}{digits(2)}", digits(3, 2 if good else 0), digits(4)
        return (f"({a}) {b}-{c}", f"{a}-{b}-{c}", f"{a}.{b}.{c}", f"{a} {b} {c}")[pick(4)]

    def account(good: bool) -> str:
        if good:
            return f"{('DE', 'FR', 'GB', 'NL', 'ES')[pick(5)]}{digits(2)} " + " ".join(digits(4) for _ in range(4 + pick(2))) + f" {digits(2)}"
        return "".join("ABCDEFGHKX"[pick(10)] for _ in range(2)) + digits(2) + "".join("ABCDEF0123456789"[pick(16)] for _ in range(12 + 4 * pick(3)))

    forms = {
        "email": lambda good: f"{word()}.{word()}@{word()}.{('com', 'org', 'net')[pick(3)]}" if good else f"{word()}@{pick(9)}.{pick(20)}",
        "ip": lambda good: octets(256) if good else octets(12), "card": card,
        "phone": lambda good: f"+{1 + pick(98)} {digits(3, 1)} {digits(3)} {digits(3 + pick(2))}" if good else f"+{digits(3)} {digits(2)}.{digits(1)}", "email_spelled": spelled, "phone_local": local,
        "national_id": lambda good: f"{1 + pick(5)}{digits(2)}-{digits(2, 1)}-{digits(4, 1)}" if good else f"{('000', '666', '9' + digits(2), digits(3), '9' + digits(2))[pick(5)]}-{digits(2)}-{digits(4)}", "account": account,
        "ip6": lambda good: ":".join("".join("0123456789abcdef"[pick(16)] for _ in range(4)) for _ in range(8)) if good else ":".join(digits(2) for _ in range(8)),
    }
    towards = ["you can call me on", "his telephone is", "please write to", "her mobile:", "paid by card", "the account is", "reach us under", "lives here, contact", "login from host", "id"]
    things = ["order", "part no.", "version", "invoice #", "serial:", "lot", "ref.", "see item", "batch", "case", "model", "figure", "page", "built on", "section"]
    out = []
    for kind, form in forms.items():
        for i in range(2 * each):
            good = i % 2 == 0
            r = pick(30)
            before = "" if r < 12 else (towards if (r < 29) == good else things)[pick(10)] + " "
            glue = ("x", "", "", "", "")[pick(5)], ("7", "a", "", "", "", "")[pick(6)]
            lead, tail = ("", "") if good else glue
            span = form(good)
            start = f"{word()} {word()} " * pick(2)
            end = (f", {word()} {word()}", "", f" {word()}")[pick(3)]
            out.append((f"{start}{before}{lead}{span}{tail}{end}", KINDS.index(kind), int(good)))
    return out


def _leaf(g: np.ndarray, h: np.ndarray) -> float:
    return float(g.sum() / (h.sum() + 1.0))


def _split(x: np.ndarray, g: np.ndarray, h: np.ndarray):
    """(gain, feature, threshold) of the best split, by gradients and curvatures."""
    best = (1e-6, -1, 0.0)
    whole = g.sum() ** 2 / (h.sum() + 1)
    for f in range(x.shape[1]):
        values = np.unique(x[:, f])
        for t in (values[:-1] + values[1:]) / 2:
            m = x[:, f] < t
            gain = g[m].sum() ** 2 / (h[m].sum() + 1) + g[~m].sum() ** 2 / (h[~m].sum() + 1) - whole
            if gain > best[0]:
                best = (float(gain), f, float(t))
    return best


def grow(x: np.ndarray, y: np.ndarray, trees: int = 24, depth: int = 3, rate: float = 0.4) -> list:
    """Boosted trees for the log odds: (feature, threshold, left, right), or a leaf's value."""

    def tree(rows: np.ndarray, g: np.ndarray, h: np.ndarray, left: int):
        gain, f, t = _split(x[rows], g[rows], h[rows]) if left and len(rows) > 3 else (0, -1, 0)
        if f < 0:
            return rate * _leaf(g[rows], h[rows])
        m = x[rows, f] < t
        return (f, t, tree(rows[m], g, h, left - 1), tree(rows[~m], g, h, left - 1))

    out, odds = [], np.zeros(len(y))
    for _ in range(trees):
        p = 1 / (1 + np.exp(-odds))
        out.append(tree(np.arange(len(y)), y - p, p * (1 - p), depth))
        odds = odds + np.array([tree_value(out[-1], row) for row in x])
    return out


def tree_value(node, row) -> float:
    while isinstance(node, tuple):
        node = node[2] if row[node[0]] < node[1] else node[3]
    return node


def tree_column(node, features: Column) -> Column:
    if not isinstance(node, tuple):
        return F.lit(round(node, 6))
    f, t, a, b = node
    return F.when(features[FEATURES[f]] < t, tree_column(a, features)).otherwise(tree_column(b, features))


def example_features(spark: SparkSession, made: list[tuple[str, int, int]]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(number of the example, label, features) of the candidates that the kinds' own generators
    find in examples, by the same expressions as for documents."""
    joined = F.lit("\x01".join(t for t, _, _ in made))
    kinds, labels = (F.split(F.lit(",".join(str(x[i]) for x in made)), ",") for i in (1, 2))
    texts = spark.range(1, numPartitions=1).select(F.posexplode(F.split(joined, "\x01")).alias("i", "text"))
    texts = texts.select("i", "text", F.get(kinds, F.col("i")).cast("int").alias("want"), F.get(labels, F.col("i")).cast("int").alias("y"))
    found = reduce(DataFrame.unionAll, [texts.where(F.col("want") == k).select("i", "y", F.explode(_matches(F.col("text"), kind)).alias("c")) for k, kind in enumerate(KINDS)])
    data = np.array(sorted((r.i, r.y, *r.f) for r in found.select("i", "y", candidate_features(F.col("c")).alias("f")).collect()), float)
    return data[:, 0].astype(int), data[:, 1], data[:, 2:]


def odds_of(trees: list, x: np.ndarray) -> np.ndarray:
    return np.array([sum(tree_value(t, row) for t in trees) for row in x])


def fit_candidates(spark: SparkSession, precision: float = 0.93) -> tuple[list, list[float]]:
    """(trees, threshold of the log odds for each kind). Trees are grown on two thirds of the
    generated examples; a kind's threshold is the least from even odds up with that precision on
    its part of the rest, or above all odds where no threshold has it."""
    i, y, x = example_features(spark, examples())
    held = i // 2 % 3 == 0
    trees = grow(x[~held], y[~held])
    odds = odds_of(trees, x)
    least = []
    for k in range(len(KINDS)):
        own = held & (x[:, 0] == k)
        pairs = [(s, y[own & (odds >= s)].mean()) for s in sorted(set(odds[own].tolist()))]
        least.append(float(max(0.0, min((s for s, p in pairs if p >= precision), default=odds.max(initial=0) + 1))))
    return trees, least


ADDED = ("n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans", "selected", "n_spans")


def _listed(spans: Column) -> Column:
    name = lambda k: F.element_at(F.array(*map(F.lit, KINDS)), k + 1)
    return F.array_join(F.transform(spans, lambda c: F.concat_ws(":", name(c["kind"]), c["start"].cast("string"), c["end"].cast("string"))), ",")


def find_pii(docs: DataFrame, model: tuple[list, list[float]] | None = None) -> DataFrame:
    """``docs`` with counts of the base kinds, the digest of the base spans, all spans as
    ``kind:start:end`` in order, those of them that trees and thresholds select, and the number
    of spans; columns of these names give way.

    Candidates of every kind are scored. ``spans`` holds each base span that passes its check
    and each freer one that is selected; ``selected`` leaves out base spans that the trees
    judge not to be personal data. Freer candidates give way to base spans that they overlap.
    """
    trees, least = model or fit_candidates(docs.sparkSession)
    text = F.coalesce("text", F.lit(""))
    out = C.without(docs, *ADDED)
    own = out.columns
    taken = {c.lower() for c in own}
    all_found = next(n for i in range(len(own) + 1) if (n := f"_found{i}") not in taken)
    found = F.concat(*[_matches(text, k) for k in KINDS])
    limit = F.array(*[F.lit(float(t)) for t in least])

    def judged(c: Column) -> Column:
        odds = let(candidate_features(c), lambda f: reduce(lambda a, b: a + b, [tree_column(t, f) for t in trees]))
        return F.struct(c["start"].alias("start"), c["kind"].alias("kind"), c["end"].alias("end"), (odds >= F.element_at(limit, c["kind"] + 1)).alias("good"), base_holds(c).alias("base"))

    def alone(k: Column) -> Column:
        is_base = lambda c: c["kind"] < BASE
        return let(F.filter(k, is_base), lambda b: F.filter(k, lambda c: is_base(c) | ~F.exists(b, lambda x: (x["start"] < c["end"]) & (x["end"] > c["start"]))))

    kept = let(let(F.transform(found, judged), lambda a: F.filter(a, lambda c: c["base"] | ((c["kind"] >= BASE) & c["good"]))), alone)
    none = F.array().cast("array<struct<start:int,kind:int,end:int,good:boolean,base:boolean>>")
    out = out.withColumn(all_found, F.when(text.rlike(r"[0-9@]|[(\[ ]at[)\] ]|:[0-9A-Fa-f]{1,4}:"), F.array_sort(kept)).otherwise(none))
    spans = F.col(all_found)
    base = F.filter(spans, lambda c: c["kind"] < BASE)
    count = lambda k: F.size(F.filter(spans, lambda c: c["kind"] == k)).cast("long")
    return out.select(
        *[F.col(f"`{c}`") for c in own], *[count(k).alias(f"n_{KINDS[k]}") for k in range(BASE)], F.sha2(_listed(base), 256).alias("base_sha256"),
        _listed(spans).alias("spans"), _listed(F.filter(spans, lambda c: c["good"])).alias("selected"), F.size(spans).cast("long").alias("n_spans"),
    )


def redact(found: DataFrame) -> DataFrame:
    """Rows of find_pii with the selected spans of ``text`` replaced by ``[KIND]``; where spans
    overlap, the one that starts first stands for what it covers."""
    items = F.filter(F.split("spans", ","), lambda s: s != "")
    text = F.coalesce("text", F.lit(""))

    def step(acc: Column, item: Column) -> Column:
        part = F.split(item, ":")
        kind, start, end = F.get(part, 0), F.get(part, 1).cast("int"), F.get(part, 2).cast("int")
        new = F.concat(acc["out"], F.substr(text, acc["at"] + 1, start - acc["at"]), F.lit("["), F.upper(kind), F.lit("]"))
        return F.when(start < acc["at"], F.struct(F.greatest(acc["at"], end).alias("at"), acc["out"].alias("out"))).otherwise(F.struct(end.alias("at"), new.alias("out")))

    done = F.aggregate(items, F.struct(F.lit(0).alias("at"), F.lit("").alias("out")), step, lambda acc: F.concat(acc["out"], F.substr(text, acc["at"] + 1, F.greatest(F.length(text) - acc["at"], F.lit(0)))))
    return found.withColumn("text", done)
