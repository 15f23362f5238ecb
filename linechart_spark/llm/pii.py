"""Personal data by weak supervision, in DataFrame functions only.

Patterns propose spans; four labelers (format check, gazetteer, context, shape)
vote on each; expectation-maximisation over the counts of all vote patterns of
the corpus estimates how reliable each labeler is.  The posteriors train a final
span classifier, a logistic regression on the characters of a span and the words
around it, over all proposals of the corpus; its probability alone decides which
proposals beyond the base findings are reported.  The texts never leave the JVM;
the driver sees one count for each vote pattern, whose number is fixed by the
labelers, and two sums for each of ``BUCKETS`` features.

Edge cases: null counts as empty; an empty text has no spans; very long texts
are scanned whole with patterns that cannot backtrack over runs; repeated rows
are each reported; an empty table gives an empty result; further columns are
kept by ``redacted`` and ignored by ``personal_data``.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import stored, text_of

KINDS = ("email", "ip", "card", "phone")
MORE = ("ssn", "iban", "name")
#: A match may begin where the last one ended or where its run begins; runs are
#: taken whole, so no text makes the search quadratic.
_LOCAL = r"[A-Za-z0-9._%+-]"
PATTERNS = {
    "email": rf"(?:\G|(?<!{_LOCAL})){_LOCAL}++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: Proposals beyond the base kinds: written-out addresses, plain national numbers,
#: identity numbers, bank accounts and titled names.
WIDER = (
    rf"(?<!{_LOCAL}){_LOCAL}++\x20?[\[(]at[\])]\x20?[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
    r"|(?<![0-9A-Za-z+-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])"
    r"|(?<![0-9A-Za-z+.-])\(?[0-9]{3}\)?[\x20.-][0-9]{3}[.-][0-9]{4}(?![0-9-])"
    r"|(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){3,7}(?![A-Za-z0-9])"
    r"|(?<![A-Za-z])(?:Mr|Mrs|Ms|Dr|Prof|Herr|Frau|Señor|Señora|Madame|Monsieur)\.?\x20\p{Lu}\p{Ll}+(?:\x20\p{Lu}\p{Ll}+)?"
)
NEEDS = {"email": "@", "ip": ".", "card": None, "phone": "+"}
#: Frequent names, domain endings, countries with account numbers of
#: that form, leading digits of card issuers and country calling codes.
NAMES = (
    "james john robert michael william david richard joseph thomas charles mary patricia jennifer linda elizabeth barbara susan jessica sarah karen "
    "anna maria peter hans klaus jürgen wolfgang stefan andreas sabine petra monika ursula heike claudia jean pierre michel andré philippe nathalie "
    "isabelle sylvie catherine françoise carlos juan josé luis antonio manuel francisco javier carmen ana isabel laura dolores pilar "
    "smith jones taylor brown williams wilson johnson davies miller davis müller schmidt schneider fischer weber meyer wagner becker schulz hoffmann "
    "martin bernard dubois durand moreau laurent simon lefebvre leroy roux garcía gonzález rodríguez fernández lópez martínez sánchez pérez gómez"
).split()
ENDINGS = "com org net edu gov mil int io info biz eu de fr es uk at ch it nl be pt pl cz se no dk fi ie us ca mx br ar au nz jp cn in ru".split()
ACCOUNTS = "AD AE AT BE BG CH CY CZ DE DK EE ES FI FR GB GR HR HU IE IL IS IT LI LT LU LV MC MT NL NO PL PT RO SE SI SK SM TR".split()
ISSUERS = "^(?:4|5[1-5]|2[2-7]|3[47]|3[0568]|6011|65|35)"
CALLING = "^\\+(?:1|7|2[07]|3[0-469]|4[013-9]|5[1-8]|6[0-6]|8[1246]|9[0-58]|2[1-689][0-9]|3[578][0-9]|42[013]|5[09][0-9]|6[789][0-9]|8[058][0-9]|9[679][0-9])"
CONTEXT = r"(?i)(?:call|phone|tel|fax|mobile|(?:e-?)?mail|contact|reach|ssn|social security|iban|account|card|visa|mastercard|address|name|dear|ip|host|anruf|llamar|appel)[^\n]{0,12}$"
AGAINST = r"(?i)(?:version|isbn|issn|doi|page|chapter|section|order|ticket|build|release|no\.|#)\s*$"
ACCEPT = 0.8
#: Hashed features of a span, rounds of the fit, and what a feature must outweigh.
BUCKETS, ROUNDS, DAMP = 4096, 12, 0.5


def _running(values: Column, join) -> Column:
    """Running sums (or the like, by ``join``) of an array of numbers not under zero.

    They go by blocks of 128, so long lists stay far from quadratic.
    """
    empty = F.array().cast("array<bigint>")
    zero = F.struct(F.lit(0).cast("long").alias("at"), empty.alias("out"))

    def within(block: Column) -> Column:
        return F.aggregate(
            block, zero,
            lambda acc, s: F.struct(join(acc["at"], s).alias("at"), F.concat(acc["out"], F.array(join(acc["at"], s))).alias("out")),
        )

    blocks = F.transform(
        F.sequence(F.lit(0), F.greatest(F.ceil(F.size(values) / 128).cast("int") - 1, F.lit(0))), lambda b: within(F.slice(values, b * 128 + 1, 128))
    )
    return F.aggregate(
        blocks, zero,
        lambda acc, b: F.struct(join(acc["at"], b["at"]).alias("at"), F.concat(acc["out"], F.transform(b["out"], lambda x: join(acc["at"], x))).alias("out")),
        lambda acc: acc["out"],
    )


def _positions(pieces: Column, matches: Column) -> Column:
    """Starts of matches from the lengths of the text between and of the matches."""
    steps = F.transform(
        F.arrays_zip(F.slice(pieces, 1, F.size(matches)).alias("p"), matches.alias("m")), lambda z: (F.length(z["p"]) + F.length(z["m"])).cast("long")
    )
    ends = _running(steps, lambda x, y: x + y)
    return F.transform(F.arrays_zip(ends.alias("e"), matches.alias("m")), lambda z: z["e"] - F.length(z["m"]))


def _digits(m: Column) -> Column:
    return F.regexp_replace(m, "[^0-9]", "")


def luhn(digits: Column) -> Column:
    """Whether a string of digits passes the mod-10 check."""
    back = F.reverse(digits)
    total = F.aggregate(
        F.sequence(F.lit(1), F.greatest(F.length(back), F.lit(1))), F.lit(0),
        lambda acc, i: acc + F.when(i % 2 == 1, F.substring(back, i, F.lit(1)).cast("int")).otherwise(
            F.element_at(F.array(*[F.lit(x) for x in (0, 2, 4, 6, 8, 1, 3, 5, 7, 9)]), F.substring(back, i, F.lit(1)).cast("int") + 1)
        ),
    )
    return (F.length(digits) > 0) & (total % 10 == 0)


def _valid(kind: str, m: Column) -> Column:
    if kind == "ip":
        return F.forall(F.split(m, "\\."), lambda p: (F.length(F.regexp_replace(p, "^0+", "")) <= 3) & (F.substring(F.lpad(F.regexp_replace(p, "^0+", ""), 3, "0"), 1, 3) <= "255"))
    if kind == "card":
        d = _digits(m)
        return F.when(F.length(d).between(16, 19), luhn(d)).otherwise(F.lit(False))
    if kind == "phone":
        return F.length(_digits(m)).between(8, 15)
    return F.lit(True)


def _vote(yes: Column, no: Column) -> Column:
    return F.when(no, F.lit("n")).when(yes, F.lit("y")).otherwise(F.lit("-"))


def _listed(kind: Column, m: Column, only: str | None) -> Column:
    """Whether the gazetteers know a span of this kind; ``only`` names it where it is known beforehand."""
    words = F.split(F.lower(m), r"[^\p{L}]+")
    rules = {
        "email": lambda: F.element_at(F.split(F.lower(m), r"\."), -1).isin(ENDINGS),
        "iban": lambda: F.substring(m, 1, 2).isin(ACCOUNTS),
        "card": lambda: m.rlike(ISSUERS),
        "phone": lambda: m.rlike(CALLING),
        "name": lambda: F.exists(words, lambda w: w.isin(NAMES)),
    }
    if only:
        return rules[only]() if only in rules else F.lit(False)
    found = F.lit(False)
    for name in ("email", "iban", "name"):
        found = F.when(kind == name, rules[name]()).otherwise(found)
    return found


def _account_holds(m: Column) -> Column:
    """Whether an account number passes its mod-97 check."""
    plain = F.regexp_replace(m, " ", "")
    turned = F.concat(F.substring(plain, 5, 60), F.substring(plain, 1, 4))
    step = lambda acc, c: F.when(c.between("0", "9"), acc * 10 + c.cast("int")).otherwise(acc * 100 + F.ascii(c) - 55) % 97
    return F.aggregate(F.filter(F.split(turned, ""), lambda c: c != ""), F.lit(0), step) == 1


def _features(kind: Column, m: Column, before: Column, after: Column) -> Column:
    """Hashed features of a span: its characters, and the words and signs around it."""
    flat = F.translate(F.regexp_replace(F.regexp_replace(F.regexp_replace(m, r"\p{Lu}", "A"), r"\p{Ll}", "a"), "[0-9]", "9"), " ", "_")
    last = F.regexp_extract(F.lower(before), r"(\p{L}+)[^\p{L}\n]*$", 1)
    two = F.regexp_extract(F.lower(before), r"(\p{L}+[^\p{L}\n]+\p{L}+)[^\p{L}\n]*$", 1)
    follow = F.regexp_extract(F.lower(after), r"^[^\p{L}\n]*(\p{L}+)", 1)
    parts = (
        ("kind", F.lit("")), ("length", F.least(F.floor(F.length(m) / 4), F.lit(12)).cast("string")),
        ("digits", F.least(F.length(_digits(m)), F.lit(20)).cast("string")), ("shape", F.substring(F.regexp_replace(flat, r"(.)\1+", "$1"), 1, 24)),
        ("head", F.lower(F.substring(m, 1, 3))), ("tail", F.lower(F.substring(m, -4, 4))), ("last", last), ("two", two), ("follow", follow),
        ("left", F.substring(before, -1, 1)), ("right", F.substring(after, 1, 1)),
    )
    hashed = [F.pmod(F.xxhash64(F.lit(name), kind, value), F.lit(BUCKETS)).cast("int") for name, value in parts]
    return F.array(*hashed)


#: Features of one span.
WIDTH = 11


def _struct(kind: Column, only: str | None, valid: Column, m: Column, before: Column, after: Column, start: Column) -> Column:
    """One proposal: kind, place, whether it is a base finding, its votes and its features.

    The pattern of a base kind is its own format check; of the wider kinds only some
    have one, and neither pattern nor length of the rest says anything.
    """
    length = F.length(m)
    flat = F.length(F.regexp_replace(m, "(.)\\1{5,}", "")) < length
    if only:
        form, shape, mark = _vote(valid, ~valid), _vote(length.between(7, 40), flat | (length > 80)), ""
    else:
        iban, ssn = kind == "iban", (kind == "ssn") & m.rlike("^(?:000|9[0-9]{2}|666)-|-00-|-0000$")
        account = F.when(iban, _account_holds(m)).otherwise(F.lit(False))
        form, shape, mark = _vote(account, ssn | (iban & ~account)), _vote(F.lit(False), flat | (length > 80)), "*"
    against = m.rlike("^(?:0|127|255)\\.") if only == "ip" else F.lit(False)
    votes = F.concat_ws("", form, _vote(_listed(kind, m, only), against), _vote(before.rlike(CONTEXT), before.rlike(AGAINST)), shape)
    return F.struct(
        kind.alias("kind"), start.alias("start"), (start + length).alias("end"), (valid if only else F.lit(False)).alias("base"),
        F.concat(kind, F.lit(mark + ":"), votes).alias("votes"), _features(kind, m, before, after).alias("x"),
    )


_TYPE = "array<struct<kind:string,start:bigint,end:bigint,base:boolean,votes:string,x:array<int>>>"


def _proposals_of(text: Column, pattern: str, kind, only: str | None) -> Column:
    pieces, matches = F.split(text, pattern, -1), F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    n = F.size(matches)
    zipped = F.arrays_zip(matches.alias("m"), F.slice(pieces, 1, n).alias("p"), F.slice(pieces, 2, n).alias("q"), _positions(pieces, matches).alias("s"))
    if only == "card":  # shorter runs of digits are numbers and propose nothing
        zipped = F.filter(zipped, lambda z: F.length(_digits(z["m"])) >= 13)

    def one(z):
        valid = _valid(only, z["m"]) if only else F.lit(False)
        return _struct(kind(z["m"]), only, valid, z["m"], F.substring(z["p"], -30, 30), F.substring(z["q"], 1, 20), z["s"])

    return F.transform(zipped, one)


def proposals(text: Column) -> Column:
    """Array of proposals of a text, base kinds in their listed order, then by start."""
    none = F.array().cast(_TYPE)
    digits = text.rlike("[0-9]")
    parts = []
    for kind in KINDS:
        need = text.contains(NEEDS[kind]) if NEEDS[kind] else text.rlike("[0-9](?:[ -]?[0-9]){12}")
        need = need if kind == "email" else digits & need
        found = _proposals_of(text, PATTERNS[kind], lambda m, k=kind: F.lit(k), kind)
        parts.append(F.when(need, found.cast(_TYPE)).otherwise(none))
    wide = lambda m: (
        F.when(m.rlike("^[0-9]{3}-[0-9]{2}-[0-9]{4}$"), "ssn").when(m.rlike("[\\[(]at[\\])]"), "email")
        .when(m.rlike("^[A-Z]{2}[0-9]{2}"), "iban").when(m.rlike("^\\(?[0-9]"), "phone").otherwise("name")
    )
    found = _proposals_of(text, WIDER, wide, None)
    parts.append(F.when(digits | text.rlike("[\\[(]at[\\])]|(?:Mrs?|Ms|Dr|Prof|Herr|Frau|Señora?|Madame|Monsieur)\\.?\\x20\\p{Lu}"), found.cast(_TYPE)).otherwise(none))
    return F.concat(*parts)


def reliabilities(counts: dict[str, int], rounds: int = 60) -> tuple[dict[str, float], list[dict[str, tuple[float, float]]]]:
    """Posterior of each vote pattern, and each labeler's vote chances given no / yes.

    ``counts`` maps 'kind:votes' to the number of proposals with these votes, with
    a star behind a wider kind.  What a base pattern finds is settled by its format
    check and anchors the rest.  Of the others yes and no are equally likely before
    the votes.
    """
    keys = sorted(counts)
    votes = {k: k.split(":")[1] for k in keys}
    known = {k: float(votes[k][0] == "y") for k in keys if "*" not in k}
    post = {k: known.get(k, 0.5 + 0.2 * max(-2, min(2, votes[k].count("y") - votes[k].count("n")))) for k in keys}
    tables: list[dict[str, tuple[float, float]]] = []
    for _ in range(rounds):
        tables = []
        for j in range(4):
            table = {}
            for v in "yn":
                yes = sum(counts[k] * post[k] for k in keys if votes[k][j] == v)
                no = sum(counts[k] * (1 - post[k]) for k in keys if votes[k][j] == v)
                table[v] = (no, yes)
            total = [sum(t[i] for t in table.values()) for i in (0, 1)]
            # of those who speak; prior counts say that a yes speaks for and a no against
            lean = {"y": (1.0, 3.0), "n": (3.0, 1.0)}
            tables.append({v: tuple((table[v][i] + lean[v][i]) / (total[i] + 4) for i in (0, 1)) for v in table})
        for k in keys:
            # a labeler that abstains says nothing: whether it could speak at all hangs on the kind
            odds = sum(math.log(tables[j][votes[k][j]][1] / tables[j][votes[k][j]][0]) for j in range(4) if votes[k][j] != "-")
            post[k] = known.get(k, 1 / (1 + math.exp(-max(-40.0, min(40.0, odds)))))
    return post, tables


def _weight_column(weights: list[float]) -> Column:
    """Weights as one folded literal."""
    return F.split(F.lit(",".join(f"{w:.6g}" for w in weights)), ",").cast("array<double>")


def span_probability(x: Column, weights: list[float]) -> Column:
    """The classifier's probability that a span with these features is personal data."""
    table = _weight_column(weights)
    z = F.aggregate(x, F.lit(0.0), lambda acc, i: acc + F.get(table, i))
    return 1 / (1 + F.exp(-F.greatest(F.least(z, F.lit(40.0)), F.lit(-40.0))))


def span_classifier(spans: DataFrame, post: dict[str, float], rounds: int = ROUNDS) -> list[float]:
    """Weights of a logistic regression over all proposals, trained on the posteriors of their votes.

    ``spans`` has columns ``votes`` and ``x``.  A round is one aggregation to two
    sums a feature; with ``WIDTH`` features a span the steps keep to a bound of the
    curvature and gain speed by momentum.
    """
    weights, last = [0.0] * BUCKETS, [0.0] * BUCKETS
    if not post:
        return weights
    target = F.element_at(F.create_map(*[v for k, p in sorted(post.items()) for v in (F.lit(k), F.lit(float(p)))]), F.col("votes"))
    cases = stored(spans.groupBy("votes", "x").agg(F.count(F.lit(1)).alias("n")).withColumn("y", target))
    for turn in range(rounds):
        ahead = [w + turn / (turn + 3) * (w - o) for w, o in zip(weights, last)]
        off = (F.col("y") - span_probability(F.col("x"), ahead)) * F.col("n")
        rows = cases.select(F.explode("x").alias("f"), off.alias("off"), "n").groupBy("f").agg(F.sum("off").alias("off"), F.sum("n").alias("n")).collect()
        last, weights = weights, ahead
        for r in rows:
            weights[r["f"]] += (r["off"] - DAMP * ahead[r["f"]]) / (0.25 * WIDTH * r["n"] + DAMP)
    return weights


def learnt(found: DataFrame) -> list[float]:
    """The span classifier of a corpus from its proposals (column ``found``)."""
    spans = found.select(F.explode("found").alias("f")).select("f.votes", "f.x")
    counts = {r["votes"]: r["count"] for r in spans.groupBy("votes").count().collect()}
    return span_classifier(spans, reliabilities(counts)[0]) if counts else [0.0] * BUCKETS


def _kept(found: Column, weights: list[float], least: float = ACCEPT) -> tuple[Column, Column]:
    """Base spans, and accepted further spans that overlap none of them."""
    base = F.filter(found, lambda f: f["base"])
    wider = F.filter(found, lambda f: ~f["base"] & (span_probability(f["x"], weights) >= least))
    free = F.filter(wider, lambda w: ~F.exists(base, lambda b: (b["start"] < w["end"]) & (w["start"] < b["end"])))
    return base, free


def personal_data(docs: DataFrame) -> DataFrame:
    """(doc_id, base, extra): arrays of (kind, start, end) of every whole text."""
    slim = docs.select(docs["doc_id"].alias("doc_id"), text_of(docs).alias("text"))
    found = stored(slim.select("doc_id", proposals(F.col("text")).alias("found")))
    base, free = _kept(F.col("found"), learnt(found))
    slimmer = lambda c: F.transform(c, lambda f: F.struct(f["kind"].alias("kind"), f["start"].alias("start"), f["end"].alias("end")))
    return found.select("doc_id", slimmer(base).alias("base"), slimmer(free).alias("extra"))


#: Characters of a block of text when spans are cut out.
BLOCK = 4096


def _between(blocks: Column, a: Column, b: Column) -> Column:
    """Characters a to b (exclusive) of a text given as blocks: touches only the blocks it needs."""
    i, j = F.floor(a / BLOCK).cast("int"), F.floor(b / BLOCK).cast("int")
    at, to = (a % BLOCK).cast("int"), (b % BLOCK).cast("int")
    head = F.coalesce(F.get(blocks, i), F.lit(""))
    tail = F.coalesce(F.substring(F.get(blocks, j), F.lit(1), to), F.lit(""))
    middle = F.array_join(F.slice(blocks, i + 2, F.greatest(j - i - 1, F.lit(0))), "")
    return F.when(i == j, F.substring(head, at + 1, (b - a).cast("int"))).otherwise(F.concat(F.substring(head, at + 1, F.lit(BLOCK)), middle, tail))


def redacted(docs: DataFrame) -> DataFrame:
    """``docs`` with every span replaced by its kind in brackets; null texts stay null.

    ``n_chars``, where present, is counted anew.  The rows are written once with
    their proposals: reading them again costs far less than a second scan.
    Spans that overlap go together under the kind of the first.
    """
    names = docs.columns
    marked = stored(docs.select(F.struct(*[docs[c] for c in names]).alias("row"), proposals(text_of(docs)).alias("found")))
    base, free = _kept(F.col("found"), learnt(marked))
    spans = F.array_sort(F.transform(F.concat(base, free), lambda f: F.struct(f["start"].alias("start"), f["end"].alias("end"), f["kind"].alias("kind"))))
    marked = marked.withColumn("spans", spans).withColumn("reach", _running(F.transform("spans", lambda s: s["end"]), F.greatest))
    text = F.coalesce(F.col("row")["text"].cast("string"), F.lit(""))
    marked = marked.withColumn("blocks", F.when(F.size("spans") > 0, F.regexp_extract_all(text, F.lit("(?s).{1,%d}" % BLOCK), F.lit(0))))

    def cut(s: Column, i: Column) -> Column:
        before = F.coalesce(F.get(F.col("reach"), i - 1), F.lit(0).cast("long"))
        return F.when(s["start"] >= before, F.concat(_between(F.col("blocks"), before, s["start"]), F.lit("["), F.upper(s["kind"]), F.lit("]"))).otherwise(F.lit(""))

    rest = _between(F.col("blocks"), F.element_at("reach", -1), F.length(text).cast("long"))
    clean = F.when(F.size("spans") > 0, F.concat(F.array_join(F.transform("spans", cut), ""), rest)).otherwise(F.col("row")["text"])
    marked = marked.withColumn("clean", clean)
    out = {"text": F.col("clean")}
    if "n_chars" in names:
        out["n_chars"] = F.when(F.size("spans") > 0, F.length("clean").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("row")["n_chars"])
    return marked.select(*[out.get(n, F.col("row")[n]).alias(n) for n in names])
