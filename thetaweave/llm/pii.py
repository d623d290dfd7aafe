"""Personal data by weak supervision, with DataFrame functions only.

Base spans are found by fixed patterns and tests and always stay.  Further candidates are judged:
base-shaped strings that fail their test, telephone numbers without a country prefix, values
assigned to a credential's name, hexadecimal runs of 32 characters or more in either case, and runs
of 20 or more letters, digits and base64 marks that mix letters and digits.  Labelers of three sorts vote on every candidate of the corpus (pattern tests; gazetteers of domains, issuer
and country prefixes; words in the context), expectation-maximisation estimates how reliable each
labeler is for each kind, and a logistic span classifier is fitted to the resulting posteriors over
votes and shape.  A candidate that it accepts is added, except where its test settles the matter: a
digit string with a wrong check digit is no card and a part over 255 makes no address, so that these
teach the labelers' reliabilities only.

Labelers see each candidate once; what reaches the driver is one count for each kind and
pattern of votes and shape, a bounded table over the whole corpus.

Patterns are written so that Java's matcher neither recurses nor rescans: runs are possessive,
and a match may start only where no longer one could.

Defined results: null and empty texts have no spans; positions are code points, the end is
exclusive; repeated rows give equal results; an empty table gives no rows.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from thetaweave.llm.store import materialize

# Kinds in the order of the digest, and their patterns.
BASE_KINDS = ("email", "ip", "card", "phone")
KINDS = (*BASE_KINDS, "secret")
PATTERNS = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"(?<![0-9])(?<![0-9][\x20-])[0-9](?:[\x20-]?[0-9]){13,18}+(?![\x20-]?[0-9])",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
    "secret": "|".join(
        (
            r"(?<![0-9A-Za-z])(?i:password|passwd|pwd|passphrase|token|secret|credentials?|api[_-]?key|access[_-]?key|secret[_-]?key|private[_-]?key)[\"']?\s{0,3}+[:=]\s{0,3}+(?:[\"']|(?=[^\s\"',;<>(){}\[\]0-9]*+[0-9]))[^\s\"',;<>(){}\[\]]{6,}+",
            r"(?<![0-9A-Za-z_])[0-9A-Fa-f]{32,}+(?![0-9A-Za-z_])",
            # Runs that hold a hexadecimal one, such as paths, are left to the line above.
            r"(?<![0-9A-Za-z_+/=-])(?=[A-Za-z_+/=-]*+[0-9])(?=[0-9_+/=-]*+[A-Za-z])(?![0-9A-Za-z_+/=-]*?(?<![0-9A-Za-z_])[0-9A-Fa-f]{32,}+(?![0-9A-Za-z_]))[0-9A-Za-z_+/=-]{20,}+",
        )
    ),
    "national": r"(?<![0-9A-Za-z+.])(?:\([0-9]{2,5}\)|0[0-9]{1,4}|[0-9]{3})[\x20/.-]{0,2}[0-9]{3,4}[\x20.-]?[0-9]{3,5}(?![0-9A-Za-z])(?!\.[0-9])",
}
# What leads to the value in a match, and kinds of patterns that aren't named by their kind.
LEADS = {"secret": r"^(?i:[a-z]+(?:[_-]?key)?)[\"']?\s{0,3}+[:=]\s{0,3}+[\"']?(?=.)"}
KIND_OF = {"national": "phone"}
SETTLED = tuple(map(KINDS.index, ("ip", "card")))  # a failed test is proof
GATES = {"email": "@", "phone": "+", "ip": "."}
MARKS = r"^(sk|pk|rk|gh[opsu]|glpat|xox[abp]|AKIA|ASIA|AIza|eyJ)"
DOMAIN_ENDS = ("com", "org", "net", "edu", "gov", "info", "io", "de", "fr", "es", "uk", "eu", "it", "nl", "at", "ch", "be")
COUNTRIES = ("+1", "+33", "+34", "+39", "+41", "+43", "+44", "+49", "+52", "+54", "+55", "+61", "+81", "+86", "+91")
CUES = {
    "email": r"(?i)\b(e-?mail|contact|write|courriel|correo|kontakt)\b",
    "ip": r"(?i)\b(ip|host|server|address|from|client)\b",
    "card": r"(?i)\b(card|visa|credit|karte|carte|tarjeta|payment)\b",
    "phone": r"(?i)\b(tel|phone|call|mobile|fax|telefon|tel[eé]fono)\b",
    "secret": r"(?i)(token|key|secret|passw|auth|bearer|credential)",
}
AGAINST = r"(?i)\b(isbn|issn|invoice|order|version|sha1|sha256|md5|commit|checksum|hash|example|sample)\b[^\n]{0,12}$"
VOTES = ("test", "gazetteer", "cue", "against", "alone")
LOT = 64  # hits whose places are found together


def digits(x: Column) -> Column:
    return F.regexp_replace(x, r"[^0-9]", "")


def luhn(d: Column) -> Column:
    """Whether the weighted digit sum is a multiple of ten."""

    def add(total, i):
        x = F.substring(d, F.length(d) - i + 1, F.lit(1)).cast("int")
        twice = F.when(x > 4, x * 2 - 9).otherwise(x * 2)
        return total + F.when(i % 2 == 0, twice).otherwise(x)

    return F.aggregate(F.sequence(F.lit(1), F.length(d)), F.lit(0), add) % 10 == 0


def octets(x: Column) -> Column:
    """Whether every part is at most 255, whatever its leading zeros."""
    return F.forall(F.split(x, r"\."), lambda p: (F.length(F.ltrim(p, F.lit("0"))) <= 3) & (F.right(p, F.lit(3)).cast("int") <= 255))


def passes(kind: str, x: Column) -> Column:
    if kind == "ip":
        return octets(x)
    if kind == "card":
        return luhn(digits(x))
    if kind == "phone":
        return F.length(digits(x)).between(10, 15)
    return F.lit(kind == "email")


def vote(yes: Column, no: Column | None = None) -> Column:
    """1 for, -1 against, 0 for no opinion."""
    out = F.when(yes, 1)
    if no is not None:
        out = out.when(no, -1)
    return out.otherwise(0).cast("int")


def votes(kind: str, x: Column, before: Column, after: Column) -> dict[str, Column]:
    d = digits(x)
    common = {
        "test": None,
        "gazetteer": None,
        "cue": vote(before.rlike(CUES[KIND_OF.get(kind, kind)])),
        "against": vote(F.lit(False), before.rlike(AGAINST)),
        "alone": vote(~before.rlike(r"[A-Za-z0-9_/=]$") & ~after.rlike(r"^[A-Za-z0-9_/=@]"), F.lit(True)),
    }
    if kind == "email":
        test, no_test = x.rlike(r"\.[A-Za-z]{2,12}$"), x.rlike(r"(\.\.|^[.-])")
        names = F.element_at(F.split(F.lower(x), r"\."), -1).isin(*DOMAIN_ENDS)
    elif kind == "ip":
        test, no_test = octets(x), ~octets(x)
        names = ~x.rlike(r"^(0|10|127|255)\.")
    elif kind == "card":
        test, no_test = luhn(d), ~luhn(d)
        names = d.rlike(r"^(4|5[1-5]|2[2-7]|3[47]|6)")
    elif kind == "national":
        test, no_test = F.length(d).between(9, 12), ~F.length(d).between(9, 12)
        names = x.rlike(r"^(\(|0[1-9])")
    elif kind == "phone":
        test, no_test = F.length(d).between(10, 15), ~F.length(d).between(10, 15)
        names = F.exists(F.array(*map(F.lit, COUNTRIES)), lambda c: x.startswith(c))
    else:
        mixes, hexes = x.rlike("[A-Za-z]") & x.rlike("[0-9]"), ~x.rlike("[^0-9A-Fa-f]")
        test = mixes & (hexes | x.rlike("[A-Z]") & x.rlike("[a-z]"))
        no_test = ~mixes | ~test & x.rlike("[/_-]")
        names = x.rlike(MARKS) | hexes & F.length(x).isin(32, 40, 64, 128)
        return common | {"test": vote(test, no_test), "gazetteer": vote(names)}
    return common | {"test": vote(test, no_test), "gazetteer": vote(names, ~names)}


def surrounded(text: Column, kind: str, hits: Column) -> Column:
    """The hits of one pattern, each with the text up to the hit before it and up to the next."""
    between = F.split(text, PATTERNS[kind], -1)
    zipped = F.arrays_zip(hits.alias("hit"), F.slice(between, F.lit(1), F.size(hits)).alias("before"), F.slice(between, F.lit(2), F.size(hits)).alias("after"))
    return F.when(F.size(hits) > 0, zipped).otherwise(F.array().cast("array<struct<hit: string, before: string, after: string>>"))


def located(zipped: Column, kind: str) -> Column:
    """Array of candidates of one pattern, from a column of surrounded hits: place, base test, votes and shape.

    The text between the hits gives their places by running sums, and their contexts.
    """
    row = "struct<kind:int,lo:int,hi:int,base:boolean," + ",".join(f"{v}:int" for v in VOTES) + ",size:int>"
    many = F.array().cast(f"array<{row}>")
    lots = F.sequence(F.lit(0), F.floor((F.size(zipped) - 1) / LOT).cast("int"))
    lot = lambda i: F.slice(zipped, i * LOT + 1, F.lit(LOT))

    def add(state, x):
        whole, before, after = x["hit"], x["before"], x["after"]
        hit = F.regexp_replace(whole, LEADS[kind], "") if kind in LEADS else whole
        hi = state["at"] + F.length(before) + F.length(whole)
        lo = hi - F.length(hit)
        near = F.right(F.concat(F.right(before, F.lit(40)), F.left(whole, F.length(whole) - F.length(hit))), F.lit(40)) if kind in LEADS else F.right(before, F.lit(40))
        beyond = F.left(after, F.lit(8))
        made = F.struct(
            F.lit(KINDS.index(KIND_OF.get(kind, kind))).alias("kind"), lo.alias("lo"), hi.alias("hi"), passes(kind, hit).alias("base"),
            *[v.alias(k) for k, v in votes(kind, hit, near, beyond).items()],
            F.least(F.floor(F.length(hit) / 8), F.lit(8)).cast("int").alias("size"),
        )
        return F.struct(hi.alias("at"), F.concat(state["found"], F.array(made.cast(row))).alias("found"))

    # Arrays grow by copying, so hits are taken in lots, each from the place where the lots before end.
    length = lambda x: F.length(x["before"]) + F.length(x["hit"])
    starts = F.aggregate(
        lots, F.struct(F.lit(0).alias("at"), F.array().cast("array<int>").alias("all")),
        lambda s, i: F.struct((s["at"] + F.aggregate(lot(i), F.lit(0), lambda n, x: n + length(x))).alias("at"), F.concat(s["all"], F.array(s["at"])).alias("all")),
        lambda s: s["all"],
    )
    part = lambda at, i: F.aggregate(lot(i), F.struct(at.alias("at"), many.alias("found")), add, lambda s: s["found"])
    found = F.flatten(F.transform(starts, part))
    return F.when(F.size(zipped) > 0, found).otherwise(many)


def candidates(docs: DataFrame) -> DataFrame:
    """doc_id and all candidates of each text."""
    text = F.coalesce(F.col("text"), F.lit(""))
    none = F.array().cast("array<string>")
    hits = {k: F.regexp_extract_all(F.col("x"), F.lit(p), F.lit(0)) for k, p in PATTERNS.items()}
    gated = {k: F.when(F.contains(F.col("x"), F.lit(GATES[k])), h).otherwise(none) if k in GATES else h for k, h in hits.items()}
    frame = docs.select("doc_id", text.alias("x")).select("doc_id", "x", *[h.alias(k) for k, h in gated.items()])
    around = frame.select("doc_id", *[surrounded(F.col("x"), k, F.col(k)).alias(k) for k in PATTERNS])
    each = around.select("doc_id", *[located(F.col(k), k).alias(k) for k in PATTERNS])
    found = each.select("doc_id", F.concat(*KINDS).alias("found"), F.col("national").alias("more"))
    # A number without prefix is no candidate where it is part of one of the others.
    apart = F.filter("more", lambda m: ~F.exists("found", lambda c: (c["lo"] < m["hi"]) & (m["lo"] < c["hi"])))
    return found.select("doc_id", F.when(F.size("more") > 0, F.concat("found", apart)).otherwise(F.col("found")).alias("found"))


def reliabilities(rows: list[tuple[tuple[int, ...], float]], turns: int = 40) -> tuple[float, list[tuple[dict, dict]], list[float]]:
    """Expectation-maximisation over counted vote patterns: prior, vote probabilities by truth, posteriors."""
    posterior = [1 / (1 + math.exp(-1.5 * sum(v))) for v, _ in rows]
    n = len(rows[0][0]) if rows else 0
    prior, tables = 0.5, []
    for _ in range(turns):
        total = sum(c for _, c in rows)
        good = sum(p * c for p, (_, c) in zip(posterior, rows))
        prior = (good + 1) / (total + 2)
        tables = []
        for j in range(n):
            pair = []
            for truth in (True, False):
                share = {v: 0.5 for v in (-1, 0, 1)}
                for p, (v, c) in zip(posterior, rows):
                    share[v[j]] += c * (p if truth else 1 - p)
                whole = sum(share.values())
                pair.append({v: x / whole for v, x in share.items()})
            tables.append(tuple(pair))
        posterior = []
        for v, _ in rows:
            a = math.log(prior) + sum(math.log(tables[j][0][v[j]]) for j in range(n))
            b = math.log(1 - prior) + sum(math.log(tables[j][1][v[j]]) for j in range(n))
            posterior.append(1 / (1 + math.exp(max(-50.0, min(50.0, b - a)))))
    return prior, tables, posterior


def features(kind: int, v: tuple[int, ...], size: int) -> list[float]:
    return [1.0, *[float(x) for x in v], *[1.0 if kind == k else 0.0 for k in range(len(KINDS))], size / 8.0]


def classifier(rows: list[tuple[int, tuple[int, ...], int, float]], posterior: list[float], turns: int = 400, rate: float = 0.5) -> list[float]:
    """Weights of a logistic span classifier fitted to posteriors, each pattern weighed by the log of its count."""
    data = [(features(k, v, s), p, math.log1p(c)) for (k, v, s, c), p in zip(rows, posterior)]
    weight = [0.0] * (len(VOTES) + len(KINDS) + 2)
    total = sum(c for _, _, c in data) or 1.0
    for _ in range(turns):
        grad = [0.001 * w for w in weight]
        for x, p, c in data:
            err = (1 / (1 + math.exp(-max(-30.0, min(30.0, sum(a * b for a, b in zip(weight, x)))))) - p) * c / total
            for i, a in enumerate(x):
                grad[i] += err * a
        weight = [w - rate * g for w, g in zip(weight, grad)]
    return weight


def fit(found: DataFrame) -> list[float]:
    """Classifier weights from the vote patterns of all candidates."""
    flat = found.select(F.explode("found").alias("c")).select("c.*")
    counted = flat.groupBy("kind", *VOTES, "size").agg(F.count("*").alias("n")).collect()
    rows = sorted((r["kind"], tuple(r[v] for v in VOTES), r["size"], float(r["n"])) for r in counted)
    posterior = [0.0] * len(rows)
    for kind in range(len(KINDS)):
        at = [i for i, r in enumerate(rows) if r[0] == kind]
        if at:
            for i, p in zip(at, reliabilities([(rows[i][1], rows[i][3]) for i in at])[2]):
                posterior[i] = p
    return classifier(rows, posterior)


def accepted(c: Column, weight: list[float]) -> Column:
    """The classifier's verdict on a candidate, as an expression."""
    total = F.lit(weight[0])
    for i, v in enumerate(VOTES):
        total = total + c[v] * F.lit(weight[1 + i])
    for k in range(len(KINDS)):
        total = total + F.when(c["kind"] == k, F.lit(weight[1 + len(VOTES) + k])).otherwise(F.lit(0.0))
    return total + c["size"] / 8.0 * F.lit(weight[-1]) > 0


def joined(spans: Column) -> Column:
    """kind:start:end by start, then by kind as listed."""
    ordered = F.array_sort(F.transform(spans, lambda c: F.struct(c["lo"].alias("lo"), c["kind"].alias("kind"), c["hi"].alias("hi"))))
    names = F.array(*map(F.lit, KINDS))
    return F.array_join(F.transform(ordered, lambda c: F.concat(F.get(names, c["kind"]), F.lit(":"), c["lo"].cast("string"), F.lit(":"), c["hi"].cast("string"))), ",")


def detect(docs: DataFrame) -> DataFrame:
    """doc_id, counts and digest of the base spans, and all spans, of every row of docs."""
    found = materialize(candidates(docs), "candidates")
    weight = fit(found)
    base = F.filter("found", lambda c: c["base"])
    extra = F.filter("found", lambda c: ~c["base"] & ~c["kind"].isin(*SETTLED) & accepted(c, weight))
    split = found.select("doc_id", base.alias("base"), extra.alias("extra"))
    count = lambda k: F.size(F.filter("base", lambda c: c["kind"] == KINDS.index(k))).cast("long").alias(f"n_{k}")
    return split.select("doc_id", *[count(k) for k in BASE_KINDS], F.sha2(joined(F.col("base")).cast("binary"), 256).alias("base_sha256"), joined(F.concat("base", "extra")).alias("spans"))
