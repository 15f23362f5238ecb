"""Secret scans: fixed patterns plus a randomness test battery.

Base findings come from three patterns.  Further candidates are long runs of an
encoding's alphabet.  For every base value and candidate the encoding is inferred,
and chi-squared uniformity, runs and serial-correlation tests measure whether its
characters look random.  To say how often an ordinary string looks as random, names
are drawn as people write them, of words whose letters follow one another as in all
texts, by encoding and length class.  A candidate's chance under that is its
p-value, and within each class the step-up rule keeps the expected share of
ordinary strings among those reported under ``FDR``.  Classes too short for the
tests to tell apart report nothing by themselves.

Edge cases: null counts as empty; an empty text has no findings; very long
texts are scanned whole; repeated rows are each reported; an empty table gives
an empty result; further columns are ignored.
"""

from __future__ import annotations

import functools
import hashlib
import itertools
import math
import re
import string
from statistics import NormalDist

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import sliced, stored, text_of

KINDS = ("assign", "access", "hex")
ASSIGN = re.compile(r"""(?ai:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")
#: A cheap test before the slow pattern: its value needs a colon or an equals sign.
_MARK = re.compile(r"[:=]")
RUN = re.compile(r"[A-Za-z0-9+/_-]{20,}={0,2}")
#: Alphabets by encoding, tightest first; the shortest length at which the battery has power.
ALPHABETS = (
    ("hex", "0123456789abcdef", 32), ("HEX", "0123456789ABCDEF", 32), ("base32", string.ascii_uppercase + "234567", 26),
    ("base62", string.digits + string.ascii_uppercase + string.ascii_lowercase, 24),
    ("base64", string.digits + string.ascii_uppercase + string.ascii_lowercase + "+/", 24),
    ("base64url", string.digits + string.ascii_uppercase + string.ascii_lowercase + "-_", 24),
)
FDR = 0.05
#: A candidate whose randomness the battery itself rejects at this level is none.
REJECTED = 0.01
#: Steps of the battery's score, and its range on either side.
STEP, SPAN = 0.25, 8.0
#: Strings drawn for a class of encoding and length, and their length at most.
DRAWS, DRAWN = 300, 256
#: Letters whose neighbourhood is counted, either case; all other characters are one more.
LETTERS = string.ascii_lowercase
_PLACE = np.full(256, len(LETTERS))
_PLACE[[ord(c) for c in LETTERS]] = _PLACE[[ord(c) for c in LETTERS.upper()]] = np.arange(len(LETTERS))
#: Ordinary words that count along, so that a corpus of secrets alone has a background.
PRIOR = "the quick brown fox jumps over a lazy dog while people read and write names of files, tables, users, orders and pages in the same way everywhere"


def base_findings(text: str) -> list[tuple[int, int, str, float]]:
    """(start, end, kind, battery's p) of the fixed patterns, by start, then kind as listed."""
    out = []
    if _MARK.search(text):
        out += [(m.start(), m.end(), 0, m.group(1)) for m in ASSIGN.finditer(text) if len(m.group(1)) >= 6]
    if "AKIA" in text:
        out += [(m.start(), m.end(), 1, m.group()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 20]
    out += [(m.start(), m.end(), 2, m.group()) for m in HEX.finditer(text)]
    return [(a, b, KINDS[k], randomness(value)) for a, b, k, value in sorted(out, key=lambda f: (f[0], f[2]))]


def randomness(value: str) -> float:
    """The battery's p-value of a value in the tightest encoding that holds it; 0 if there is none."""
    chars = set(value.rstrip("="))
    if len(value) < 2 or not chars:
        return 0.0
    return next((battery(value, alphabet) for _, alphabet, _ in ALPHABETS if chars <= set(alphabet)), 0.0)


def inferred(run: str) -> tuple[str, str] | None:
    """Encoding and alphabet of a run: the tightest that holds all its characters.

    A run must mix digits with letters, and encodings with both cases must show
    both; else it is a word, a number or a constant's name.
    """
    body = run.rstrip("=")
    chars = set(body)
    if not chars & set(string.digits) or not chars - set(string.digits):
        return None
    for name, alphabet, least in ALPHABETS:
        if chars <= set(alphabet):
            if name.startswith("base6") and not (chars & set(string.ascii_lowercase) and chars & set(string.ascii_uppercase)):
                return None
            return (name, alphabet) if len(body) >= least else None
    return None


def _upper(z: float) -> float:
    return math.erfc(abs(z) / math.sqrt(2))


@functools.cache
def _kinds(alphabet: str) -> np.ndarray:
    """Group of every character: digits, signs, vowels and consonants of either case; groups of few go together."""
    names = [("digit" if c.isdigit() else "sign" if not c.isalpha() else ("upper" if c.isupper() else "lower") + ("vowel" if c in "aeiouAEIOU" else "")) for c in alphabet]
    names = ["upper" if x == "uppervowel" and len(alphabet) > 32 else x for x in names]
    names = ["upper" if x == "sign" else x for x in names]
    order = sorted(set(names))
    return np.array([order.index(x) for x in names])


def battery(run: str, alphabet: str) -> float:
    """Combined p-value of the three tests under uniform random characters.

    Small values speak against randomness.  The least of them counts, corrected for
    their number, so that one test that is passed too well hides none that fails.
    """
    body = run.rstrip("=")
    place = {c: i for i, c in enumerate(alphabet)}
    x = np.array([place[c] for c in body], float)
    n, k = len(x), len(alphabet)
    cells = min(k, max(2, n // 5))  # enough expected counts a cell
    # groupings by value, by remainder and by kind of character, so that a narrow choice shows in one of them
    ps = []
    every = np.arange(k)
    for group in ((every * cells) // k, every % cells, _kinds(alphabet)):
        size = np.bincount(group)
        want = n * size / k
        got = np.bincount(group[x.astype(int)], minlength=len(size))
        chi = float(((got - want) ** 2 / want).sum())
        d = len(size) - 1
        if not d:
            continue
        z = ((chi / d) ** (1 / 3) - (1 - 2 / (9 * d))) / math.sqrt(2 / (9 * d))
        ps.append(0.5 * math.erfc(z / math.sqrt(2)))
    high = x >= k / 2
    n1, n2 = int(high.sum()), int(n - high.sum())
    if n1 and n2:
        runs = 1 + int((high[1:] != high[:-1]).sum())
        mean = 1 + 2 * n1 * n2 / n
        var = 2 * n1 * n2 * (2 * n1 * n2 - n) / (n * n * (n - 1))
        ps.append(_upper((runs - mean) / math.sqrt(max(var, 1e-9))))
    else:
        ps.append(2.0 ** (1 - n))
    c = x - x.mean()
    s = float(c @ c)
    ps.append(_upper((float(c[1:] @ c[:-1]) / s + 1 / n) * math.sqrt(n)) if s > 0 else 0.0)
    return 1 - (1 - min(ps)) ** len(ps)


def candidates(text: str, base: list) -> list[tuple[int, int, str, float]]:
    """(start, end, encoding, p) of runs that no base finding overlaps."""
    out, at = [], 0
    for m in RUN.finditer(text):
        a, b = m.span()
        while at < len(base) and base[at][1] <= a and base[at][1] <= b:
            at += 1
        if any(s < b and a < e for s, e, *_ in itertools.takewhile(lambda f: f[0] < b, base[at:])):
            continue
        found = inferred(m.group())
        if found:
            out.append((a, b, found[0], battery(m.group(), found[1])))
    return out


def neighbours(text: str, without: list = ()) -> np.ndarray:
    """Counts of neighbouring letters of a whole text, case aside, outside the spans given."""
    if without:
        parts, at = [], 0
        for a, b, *_ in sorted(without):
            parts.append(text[at : max(a, at)])
            at = max(b, at)
        text = " ".join([*parts, text[at:]])
    at = _PLACE[np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8)]
    k = len(LETTERS) + 1
    return np.bincount(at[:-1] * k + at[1:], minlength=k * k)


_SPAN = pa.struct([("start", pa.int64()), ("end", pa.int64()), ("kind", pa.string()), ("p", pa.float64())])
_FOUND = pa.schema([("doc_id", pa.int64()), ("base", pa.list_(_SPAN)), ("more", pa.list_(_SPAN)), ("counts", pa.list_(pa.int64()))])
_DDL = "array<struct<start:long,end:long,kind:string,p:double>>"


def _findings(batches):
    """A row per document, and one more with the counts of neighbouring symbols of the whole partition."""
    counts = 0
    rows = lambda spans: [dict(zip(("start", "end", "kind", "p"), f)) for f in spans]
    for batch in batches:
        ids, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
        for some, part in sliced(ids, texts):
            base = [base_findings(t) for t in part]
            more = [candidates(t, b) for t, b in zip(part, base)]
            for t, b, m in zip(part, base, more):
                counts = counts + neighbours(t, b + m)
            columns = [pa.array(some, pa.int64()), pa.array(map(rows, base), pa.list_(_SPAN)), pa.array(map(rows, more), pa.list_(_SPAN)), pa.nulls(len(some), pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays(columns, schema=_FOUND)
    if not isinstance(counts, int):
        columns = [pa.nulls(1, pa.int64()), pa.nulls(1, pa.list_(_SPAN)), pa.nulls(1, pa.list_(_SPAN)), pa.array([counts], pa.list_(pa.int64()))]
        yield pa.RecordBatch.from_arrays(columns, schema=_FOUND)


def _probit(p: float) -> float:
    return max(-SPAN, min(SPAN, NormalDist().inv_cdf(min(max(p, 1e-15), 1 - 1e-15))))


def ordinary(counts: np.ndarray, alphabet: str, length: int, draws: int = DRAWS, seed: int = 3) -> tuple[float, float]:
    """Mean and spread of the battery's score of ordinary strings of an encoding and length.

    They are words of letters that follow one another as counted, told apart by
    capitals or by the encoding's signs, with numbers between or behind.
    """
    k = len(LETTERS) + 1
    some = [i for i, c in enumerate(LETTERS) if c in alphabet or c.upper() in alphabet]
    table = (counts + neighbours(PRIOR)).reshape(k, k)[np.ix_(some, some)] + 1e-3
    start, steps = np.cumsum(table.sum(1)), np.cumsum(table, 1)
    rng, length = np.random.default_rng(seed), min(length, DRAWN)
    at = np.searchsorted(start, rng.random(draws) * start[-1])
    lines = [at]
    for _ in range(length - 1):
        at = (steps[at] < (rng.random(draws) * steps[at, -1])[:, None]).sum(1)
        lines.append(at)
    upper, lower = "A" in alphabet, "a" in alphabet
    letters = np.array([LETTERS[i] if lower else LETTERS[i].upper() for i in some])
    digits, signs = [c for c in alphabet if c.isdigit()], [c for c in alphabet if not c.isalnum()]
    scores = []
    for row in np.stack(lines, 1):
        line, i = list(letters[row]), 0
        while i < length:  # a word, a number behind one in four
            word = int(rng.integers(3, 10))
            if upper and lower:
                line[i] = line[i].upper()
            i += word
            if i < length and signs and rng.random() < 0.5:
                line[i] = signs[int(rng.integers(len(signs)))]
                i += 1
            if rng.random() < 0.25:
                for _ in range(int(rng.integers(1, 5))):
                    if i < length:
                        line[i] = digits[int(rng.integers(len(digits)))]
                    i += 1
        scores.append(_probit(battery("".join(line), alphabet)))
    return float(np.mean(scores)), float(max(np.std(scores), 0.5))


def cutoffs(histogram: list[tuple[str, int, int, int]], counts: np.ndarray, rate: float = FDR) -> dict[tuple[str, int], int]:
    """Per (encoding, length class): the least bin of the battery's score that is reported.

    ``histogram`` rows are (encoding, length class, bin, count).  The step-up rule
    over the chances that an ordinary string of that class scores as high; a bin
    counts with its lower edge.
    """
    out, strata = {}, {}
    alphabets = {name: alphabet for name, alphabet, _ in ALPHABETS}
    for kind, size, bin_, n in histogram:
        strata.setdefault((kind, size), {})[bin_] = n
    for (kind, size), bins in sorted(strata.items()):
        mean, spread = ordinary(counts, alphabets[kind], math.ceil(2 ** (size / 2)))
        total, seen = sum(bins.values()), 0
        for b in sorted(bins, reverse=True):
            seen += bins[b]
            chance = 1 - NormalDist(mean, spread).cdf(b * STEP)
            if chance * total / seen <= rate and b * STEP >= _probit(REJECTED):
                out[kind, size] = b
    return out


def secrets(docs: DataFrame, rate: float = FDR) -> DataFrame:
    """(doc_id, base, extra): arrays of (start, end, kind, p); extra ones by the battery.

    One pass over the texts writes the findings, and one row of counts a task; a
    bounded histogram (encodings x length classes x bins) of all candidates and
    one table of neighbouring symbols give the cut-offs.
    """
    slim = docs.select(docs["doc_id"].cast("long").alias("doc_id"), text_of(docs).alias("text"))
    found = stored(slim.mapInArrow(_findings, f"doc_id long, base {_DDL}, more {_DDL}, counts array<long>"))
    rows = found.where("counts is null")
    size = lambda c: F.least(F.floor(F.log2(c["end"] - c["start"]) * 2), F.lit(40)).cast("int")
    one = rows.select(F.explode("more").alias("c"))
    # a step of the score is a step of p: bounds of the bins as literals keep this in the JVM
    edges = [NormalDist().cdf(i * STEP) for i in range(round(-SPAN / STEP) + 1, round(SPAN / STEP))]
    bins = lambda c: (F.size(F.filter(F.array(*[F.lit(e) for e in edges]), lambda e: c["p"] >= e)) + round(-SPAN / STEP)).cast("int")
    counted = one.groupBy(F.col("c.kind").alias("kind"), size(F.col("c")).alias("size"), bins(F.col("c")).alias("bin")).count().collect()
    limits: dict = {}
    if counted:
        width = (len(LETTERS) + 1) ** 2
        sums = found.where("counts is not null").select(F.posexplode("counts").alias("i", "n")).groupBy("i").agg(F.sum("n").alias("n")).collect()
        table = np.zeros(width)
        for r in sums:
            table[r["i"]] = r["n"]
        limits = cutoffs([(r["kind"], r["size"], r["bin"], r["count"]) for r in counted], table, rate)
    kept = F.filter("more", lambda c: F.lit(False))
    if limits:
        least = F.create_map(*[x for (k, s), b in sorted(limits.items()) for x in (F.lit(f"{k}:{s}"), F.lit(b))])
        wanted = lambda c: F.element_at(least, F.concat_ws(":", c["kind"], size(c).cast("string")))
        kept = F.filter("more", lambda c: F.coalesce(bins(c) >= wanted(c), F.lit(False)))
    extra = F.transform(kept, lambda c: F.struct(c["start"].alias("start"), c["end"].alias("end"), F.concat(F.lit("random-"), c["kind"]).alias("kind"), c["p"].alias("p")))
    return rows.select("doc_id", "base", extra.alias("extra"))


def digest_of(findings: list) -> str:
    return hashlib.sha256(",".join(f"{k}:{a}:{b}" for a, b, k, *_ in findings).encode()).hexdigest()
