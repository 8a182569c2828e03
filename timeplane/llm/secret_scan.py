"""Secret scanning with DataFrame functions only: three fixed patterns and a randomness test battery.

Candidates are all runs of 20 or more characters of ``[A-Za-z0-9+/_=-]``. The encoding is the smallest alphabet that
holds the run: digits (10), digits and one case of a-f (16), one case of letters (26), digits and one case of letters
(36), letters (52), or base 64 (64 + url-safe forms).

Battery. Under the hypothesis "each character is drawn uniformly and independently from that alphabet" three statistics
are formed: chi-squared of the character counts, runs above and below the middle of the alphabet, and lag-one serial
correlation. The smallest of their p-values, times three, is the run's; below ``REGULAR`` the run is a pattern of some
kind and no secret (a true key is thrown out that often).

False discoveries. What must not be reported is ordinary text: words, names, paths, numbers. It is modelled as a chain over
kinds of characters (vowel or consonant, lower or upper case, digit, other) with the usual frequencies of letters. A run's
evidence is the likelihood of uniform drawing, averaged over the nine forms an alphabet can take, over that of the chain;
for text its mean is at most one, whatever the dependence between runs. Runs that the battery throws out have none. Of the
m runs of a length class the k of most evidence are reported, for the largest k with evidence of at least m / (k fdr) in
each: the expected share of text among what is reported is then at most ``fdr`` in every class. Classes are apart because
short runs can't carry as much evidence as long ones. The threshold needs only counts by class and bin of evidence, so what
is gathered is at most ``(len(LENGTH_CLASSES) + 1) * (E_BINS + 1)`` rows, whatever the input.

Defined results: a null text counts as empty and has no spans; offsets are code points, end exclusive; spans are
ordered by start, then kind in the order of ``KINDS``; runs of digits alone are numbers, which the patterns for hex find
from 24 digits on; a text may be of any length; repeated rows and null ids are
scanned like any others; an empty table gives no rows.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from timeplane.plans.lineage import cut

# The patterns of the three base kinds.
ASSIGN = r"""((?i)password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{16,}"  # runs of 20 and more; a shorter run holds no longer one
HEX = r"[0-9a-f]{24,}"
ASSIGN_LEAST = 6
KINDS = ["assign", "access", "hex", "random"]

CANDIDATE = r"[A-Za-z0-9+/_=-]{20,}"
LENGTH_CLASSES = [24, 32, 40, 48, 64, 96, 128]
E_BINS = 400  # of a tenth of a power of ten; runs of more evidence share the last
REGULAR = 1e-4
ALPHABETS = {
    10: "0123456789", 16: "0123456789abcdef", 26: "abcdefghijklmnopqrstuvwxyz", 36: "0123456789abcdefghijklmnopqrstuvwxyz",
    52: "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz", 64: "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/",
}
FORMS = {10: "[0-9]+", 16: "[0-9a-f]+|[0-9A-F]+", 26: "[a-z]+|[A-Z]+", 36: "[0-9a-z]+|[0-9A-Z]+", 52: "[A-Za-z]+"}

ENCODINGS = 9  # the forms above with their two cases, and base 64

# Rough letter frequencies of ordinary text, a to z, in thousandths; rare letters are levelled, as they differ by language.
LETTERS = [82, 15, 28, 43, 127, 22, 20, 61, 70, 5, 10, 40, 24, 67, 75, 19, 5, 60, 63, 91, 28, 10, 24, 5, 20, 5]
SIGNS = {"-": 0.35, "_": 0.35, "/": 0.25, "+": 0.03, "=": 0.02}
VOWELS = "aeiou"
# Kinds of characters, how text goes from one to the next, and how it begins: lower vowel, lower consonant, upper vowel,
# upper consonant, digit, sign. Rough values for words, names in code, paths and numbers.
STEPS = [
    [0.25, 0.62, 0.0075, 0.0225, 0.02, 0.08], [0.52, 0.35, 0.0075, 0.0225, 0.02, 0.08], [0.12, 0.33, 0.10, 0.38, 0.02, 0.05],
    [0.30, 0.15, 0.22, 0.26, 0.02, 0.05], [0.02, 0.04, 0.02, 0.04, 0.80, 0.08], [0.17, 0.33, 0.08, 0.17, 0.15, 0.10],
]
BEGIN = [0.17, 0.33, 0.08, 0.17, 0.15, 0.10]
LETTER_CASES = ALPHABETS[52]
EVERY = LETTER_CASES + ALPHABETS[10] + "".join(SIGNS)


def _kind(c: str) -> int:
    if c.isdigit():
        return 4
    return 5 if c in SIGNS else 2 * c.isupper() + (c.lower() not in VOWELS)


def _share(c: str) -> float:
    """Of a character among those of its kind."""
    if c.isdigit() or c in SIGNS:
        return 0.1 if c.isdigit() else SIGNS[c]
    alike = [x for x in ALPHABETS[26] if (x in VOWELS) == (c.lower() in VOWELS)]
    return LETTERS[ord(c.lower()) - 97] / sum(LETTERS[ord(x) - 97] for x in alike)


def text_likelihood(codes: Column) -> Column:
    """log10 of the chain's probability of a run, from the places of its characters in ``EVERY``."""
    log = lambda xs: F.array(*[F.lit(math.log10(x)) for x in xs])
    kinds = F.array(*[F.lit(_kind(c)) for c in EVERY])
    steps, own = log([x for row in STEPS for x in row]), log([_share(c) for c in EVERY])
    kind = lambda x: F.get(kinds, x)
    first = F.get(log(BEGIN), kind(F.get(codes, F.lit(0))))
    letters = F.aggregate(codes, F.lit(0.0), lambda acc, x: acc + F.get(own, x))
    moves = F.aggregate(F.sequence(F.lit(1), F.size(codes) - 1), F.lit(0.0), lambda acc, i: acc + F.get(steps, kind(F.get(codes, i - 1)) * 6 + kind(F.get(codes, i))))
    return first + letters + moves


_SPAN = "array<struct<start:int,kind:int,end:int>>"


_NONE = f"cast(array() as {_SPAN})"
CHUNK = 128


def _matches(found: Column, around: Column, values: Column | None = None) -> Column:
    """From the matches of a pattern and what lies between them, for each match in order: code points between it and the
    one before, its length, and if it counts: always, or if its value has ``ASSIGN_LEAST`` characters."""
    parts = F.arrays_zip(found.alias("m"), F.slice(around, 1, F.size(found)).alias("b"), (found if values is None else values).alias("v"))
    counts = lambda x: F.lit(True) if values is None else F.length(x["v"]) >= ASSIGN_LEAST
    return F.transform(parts, lambda x: F.struct(F.length(x["b"]).alias("gap"), F.length(x["m"]).alias("size"), counts(x).alias("keep")))


def _located(rows: DataFrame, patterns: list[str]) -> DataFrame:
    """rows: id, row, t. Adds said (the matches of the last pattern) and m0, m1 .. for the patterns, and drops t.

    Each select looks at columns of the one before more than once, so Spark keeps them apart and a pattern is run over a
    text once, and again only where it matched.
    """
    each = range(len(patterns))
    rows = rows.select("id", "row", "t", *[F.regexp_extract_all("t", F.lit(p), F.lit(0)).alias(f"f{k}") for k, p in enumerate(patterns)])
    some = lambda k, value: F.when(F.size(f"f{k}") > 0, value).otherwise(F.expr("cast(array() as array<string>)"))
    values = some(0, F.regexp_extract_all("t", F.lit(patterns[0]), F.lit(2))).alias("v0")
    rows = rows.select("id", "row", *[f"f{k}" for k in each], values, *[some(k, F.split("t", p, -1)).alias(f"a{k}") for k, p in enumerate(patterns)])
    found = [_matches(F.col(f"f{k}"), F.col(f"a{k}"), None if k else F.col("v0")).alias(f"m{k}") for k in each]
    return rows.select("id", "row", F.col(f"f{each[-1]}").alias("said"), *found)


def _spans(matches: Column, kind: int) -> Column:
    """Spans of the matches that count. Lists grow inside chunks only, so the work follows the number of matches."""
    chunks = F.transform(F.sequence(F.lit(0), F.floor((F.size(matches) - 1) / CHUNK).cast("int")), lambda k: F.slice(matches, k * CHUNK + 1, CHUNK))
    begins = F.aggregate(
        F.transform(chunks, lambda c: F.aggregate(c, F.lit(0), lambda acc, m: acc + m["gap"] + m["size"])),
        F.struct(F.lit(0).alias("at"), F.expr("cast(array() as array<int>)").alias("all")),
        lambda acc, n: F.struct((acc["at"] + n).alias("at"), F.concat(acc["all"], F.array(acc["at"])).alias("all")),
        lambda acc: acc["all"],
    )

    def step(acc, m):
        begin = acc["at"] + m["gap"]
        end = begin + m["size"]
        span = F.array(F.struct(begin.alias("start"), F.lit(kind).alias("kind"), end.alias("end")))
        return F.struct(end.alias("at"), F.when(m["keep"], F.concat(acc["spans"], span)).otherwise(acc["spans"]).alias("spans"))

    each = F.zip_with(chunks, begins, lambda c, at: F.aggregate(c, F.struct(at.alias("at"), F.expr(_NONE).alias("spans")), step, lambda acc: acc["spans"]))
    return F.when(F.size(matches) == 0, F.expr(_NONE)).otherwise(F.flatten(each))


def normal_tail(z: Column) -> Column:
    """Upper tail of the standard normal law, to about 1e-4 relative."""
    a = F.abs(z)
    t = 1 / (1 + 0.2316419 * a)
    # Coefficients of the usual rational approximation of the normal tail.
    poly = t * (0.319381530 + t * (-0.356563782 + t * (1.781477937 + t * (-1.821255978 + t * 1.330274429))))
    upper = F.exp(-a * a / 2) * 0.3989422804014327 * poly
    return F.when(z >= 0, upper).otherwise(1 - upper)


def battery(run: Column) -> dict[str, Column]:
    """Encoding and combined p-value of a candidate run."""
    body = F.regexp_replace(run, "=+$", "")
    base, alphabet = F.lit(64), F.lit(ALPHABETS[64])
    for k, form in reversed(FORMS.items()):
        base = F.when(body.rlike(f"^({form})$"), k).otherwise(base)
        alphabet = F.when(body.rlike(f"^({form})$"), ALPHABETS[k]).otherwise(alphabet)
    plain = F.when(base >= 52, F.translate(body, "-_=", "+/A")).otherwise(F.lower(body))
    return {"base": base, "plain": plain, "alphabet": alphabet}


def _tested(df: DataFrame) -> DataFrame:
    """Adds to rows with said, base, plain, alphabet: n, the battery's p, and log10 of the evidence ``e``."""
    code = F.transform(F.split("plain", ""), lambda c: F.instr(F.col("alphabet"), c) - 1)
    df = df.withColumn("code", F.filter(code, lambda x: x >= 0)).withColumn("n", F.size("code").cast("double")).filter("n >= 8")
    body = F.regexp_replace("said", "=+$", "")
    df = df.withColumn("every", F.transform(F.split(body, ""), lambda c: F.instr(F.lit(EVERY), c) - 1)).withColumn("every", F.filter("every", lambda x: x >= 0))
    squares = F.aggregate(F.array_distinct("code"), F.lit(0.0), lambda acc, x: acc + F.pow(F.size(F.filter("code", lambda y: y == x)).cast("double"), F.lit(2)))
    k, n = F.col("base").cast("double"), F.col("n")
    chi, free = k / n * squares - n, k - 1
    # For few expected hits per cell the statistic's own variance 2(k-1)(n-1)/n is used instead of the limit law's.
    p_chi = normal_tail((chi - free) / F.sqrt(2 * free * (n - 1) / n))
    high = F.transform("code", lambda x: F.when(x * 2 >= F.col("base"), 1).otherwise(0))
    df = df.withColumn("high", high)
    turns = F.aggregate(F.sequence(F.lit(1), F.size("high") - 1), F.lit(1.0), lambda acc, i: acc + F.when(F.get("high", i) != F.get("high", i - 1), 1.0).otherwise(0.0))
    p_runs = 2 * normal_tail(F.abs((turns - (n + 1) / 2) / (F.sqrt(n - 1) / 2)))
    mid, spread = (k - 1) / 2, (k * k - 1) / 12
    lag = F.aggregate(F.sequence(F.lit(1), F.size("code") - 1), F.lit(0.0), lambda acc, i: acc + (F.get("code", i) - mid) * (F.get("code", i - 1) - mid))
    p_serial = 2 * normal_tail(F.abs(lag / (spread * F.sqrt(n - 1))))
    p = F.least(3 * F.least(p_chi, p_runs, p_serial), F.lit(1.0))
    e = -F.size("every") * F.log10(k) - math.log10(ENCODINGS) - text_likelihood(F.col("every"))
    return df.withColumn("p", p).withColumn("e", e).drop("code", "every", "high")


def _length_class(n: Column) -> Column:
    out = F.lit(0)
    for i, least in enumerate(LENGTH_CLASSES):
        out = F.when(n >= least, i + 1).otherwise(out)
    return out


def _bin(e: Column, p: Column) -> Column:
    """Bins of evidence from 1 on; 0 for less than none, and for runs the battery throws out."""
    return F.when((p < REGULAR) | (e < 0), 0).otherwise(F.least(F.floor(e * 10), F.lit(E_BINS - 1)) + 1).cast("int")


def accepted_bins(tested: DataFrame, fdr: float) -> DataFrame:
    """(cls, least_bin): runs of class cls in bins from least_bin on are reported.

    Every run counts with the least evidence of its bin, hence never more are reported than with exact values. The input
    of the window is at most one row per class and bin.
    """
    hist = tested.groupBy("cls", "bin").agg(F.count(F.lit(1)).alias("n"))
    up = Window.partitionBy("cls").orderBy(F.desc("bin"))
    hist = hist.withColumn("above", F.sum("n").over(up)).withColumn("all", F.sum("n").over(Window.partitionBy("cls")))
    least = (F.col("bin") - 1) / 10
    return hist.filter((F.col("bin") > 0) & (least >= F.log10(F.col("all") / (F.col("above") * fdr)))).groupBy("cls").agg(F.min("bin").alias("least_bin"))


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", fdr: float = 0.01) -> DataFrame:
    """One row per document: id, row key, spans sorted by start and kind, and the base spans alone.

    The text is read once: what later steps need (spans and tested runs) is written to the checkpoint folder first.
    """
    text = F.coalesce(F.col(text_col), F.lit(""))
    found = docs.select(F.col(id_col).alias("id"), F.xxhash64(text).alias("row"), text.alias("t"))
    found = _located(found, [ASSIGN, ACCESS, HEX, CANDIDATE])
    base = F.array_sort(F.concat(*[_spans(F.col(f"m{k}"), k) for k in range(3)]))
    runs = F.arrays_zip(_spans(F.col("m3"), 3).alias("span"), F.col("said").alias("said"))
    found = found.select("id", "row", base.alias("base"), runs.alias("runs"), F.monotonically_increasing_id().alias("key")).transform(cut)
    tested = found.filter(F.size("runs") > 0).select("key", F.explode("runs").alias("r")).select("key", "r.span", "r.said")
    parts = battery(F.col("said"))
    tested = _tested(tested.select("key", "span", "said", *[c.alias(n) for n, c in parts.items()]))
    tested = tested.select("key", "span", _length_class(F.col("n")).alias("cls"), _bin(F.col("e"), F.col("p")).alias("bin")).transform(cut)
    bars = accepted_bins(tested, fdr)
    random = tested.join(F.broadcast(bars), "cls").filter("bin >= least_bin")  # at most a row for each length class
    random = random.groupBy("key").agg(F.collect_list("span").alias("random"))
    out = found.select("id", "row", "base", "key").join(random, "key", "left").withColumn("random", F.coalesce("random", F.expr(_NONE)))
    # A span that meets a base one goes. Of the base spans that begin before its end, one with the farthest end decides.
    free = lambda s: ~F.exists("base", lambda b: (b["start"] < s["end"]) & (s["start"] < b["end"]))
    out = out.withColumn("random", F.filter("random", free))
    return out.select("id", "row", "base", F.array_sort(F.concat("base", "random")).alias("spans"))


def told(spans: Column) -> Column:
    names = F.array(*map(F.lit, KINDS))
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.get(names, s["kind"]), s["start"].cast("string"), s["end"].cast("string"))), ",")


def scan_digest(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", fdr: float = 0.01) -> DataFrame:
    found = scan(docs, id_col, text_col, fdr)
    count = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long")
    return found.select(F.col("id").alias(id_col), count(0).alias("n_assign"), count(1).alias("n_access"), count(2).alias("n_hex"), F.sha2(told(F.col("base")), 256).alias("base_sha256"), told(F.col("spans")).alias("spans"))


def redact(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", fdr: float = 0.01, mark: str = "[secret]") -> DataFrame:
    """The documents with every span replaced by ``mark``; overlapping spans are replaced as one. All columns and rows stay."""
    found = scan(docs, id_col, text_col, fdr).filter(F.size("spans") > 0).select(F.col("id").alias("__secret_id"), F.col("row").alias("__secret_row"), F.col("spans").alias("__secret_spans")).dropDuplicates(["__secret_id", "__secret_row"])
    text = F.coalesce(docs[text_col], F.lit(""))
    joined = docs.join(found, docs[id_col].eqNullSafe(found["__secret_id"]) & (F.xxhash64(text) == found["__secret_row"]), "left")
    first = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))
    t = F.col(text_col)

    def step(acc, s):
        gap = F.when(s["start"] >= acc["at"], F.concat(acc["out"], F.substring(t, acc["at"] + 1, s["start"] - acc["at"]), F.lit(mark))).otherwise(acc["out"])
        return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), gap.alias("out"))

    clean = F.aggregate("__secret_spans", first, step, lambda acc: F.concat(acc["out"], F.substring(t, acc["at"] + 1, F.length(t))))
    return joined.withColumn(text_col, F.when(F.col("__secret_spans").isNull(), t).otherwise(clean)).select(*docs.columns)
