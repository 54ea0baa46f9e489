"""Secret scans with DataFrame functions only: patterns, and a battery of randomness tests.

Patterns find assignments of passwords and tokens, access keys and long hexadecimal runs. Beside them, every
run of 20 or more characters of an encoding's alphabet that holds a digit is a candidate. A candidate's
encoding (hexadecimal, base 32, base 64) is inferred from its characters; then three tests ask
whether it is a uniform random string over that alphabet:

* chi-squared uniformity of its characters, standardised by the exact mean and variance for its length,
* the number of runs of characters below and above the middle of the alphabet,
* the lag-1 serial correlation of the characters' places in the alphabet.

Fisher's method combines their p-values. A discovery is a candidate that is declared random, kind `random`; a false one is an
ordinary string. Random strings have uniform p-values, ordinary ones small p-values, so the corpus's candidates with p above `SURE` tell
how many random strings there are in all, and how many of those declared down to any p are not random. Candidates are
declared down to the smallest p at which that share is at most the stated rate. This is done within bands of length, since short
strings give less evidence. The rule counts all candidates of the corpus in classes of their p-values, so it needs a few
hundred rows, not a global sort.

Edge cases: null and empty texts have no spans; a candidate that overlaps a pattern's span is that span;
rows with the same id are scanned one by one; an empty table gives no rows; a band with very few candidates
declares the one that looks most random, unless its p is below 0.001; columns of any name are kept.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .tables import free_name, saved

#: Fixed patterns of the base kinds, the group that is measured, and its least length.
ASSIGN = r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]{32,}"
KINDS = ("assign", "access", "hex", "random")
CANDIDATE = r"[A-Za-z0-9+/_=-]{20,}"
ALPHABETS = {
    "hex": ("0123456789abcdef", 16),
    "base32": ("ABCDEFGHIJKLMNOPQRSTUVWXYZ234567", 32),
    "base64": ("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/", 64),
}
#: Candidates of at most these lengths form a band; longer ones the last band.
BANDS = (31, 63)
#: Share of the strings declared random that may be ordinary ones.
FALSE_RATE = 0.05
#: p-values fall into classes of a tenth of their decimal logarithm; those below class SURE (p above 0.1) are taken for random ones'.
CLASSES = 200
SURE = 10
#: Strings of this class or a higher one (p below 0.001) are never declared random; a band is presumed to hold one random string at least.
NEVER = 30
PRESUMED = 1


def spans(text: Column, pattern: str, kind: int, measured: int, least: int) -> Column:
    """array<struct<start, kind, end>> of the leftmost matches that do not overlap, without failing ones.

    Places come from the lengths of what stands between matches, in code points.
    """
    between = F.transform(F.split(text, pattern, -1), F.length)
    hits = F.arrays_zip(
        between.alias("gap"),
        F.transform(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), F.length).alias("size"),
        F.transform(F.regexp_extract_all(text, F.lit(pattern), F.lit(measured)), F.length).alias("part"),
    )
    empty = F.array().cast("array<struct<start:int,kind:int,end:int>>")

    def step(acc: Column, hit: Column) -> Column:
        start = acc["at"] + hit["gap"]
        end = start + hit["size"]
        found = F.struct(start.alias("start"), F.lit(kind).alias("kind"), end.alias("end"))
        return F.struct(end.alias("at"), F.when(hit["part"] >= least, F.concat(acc["out"], F.array(found))).otherwise(acc["out"]).alias("out"))

    start = F.struct(F.lit(0).alias("at"), empty.alias("out"))
    return F.aggregate(F.filter(hits, lambda h: h["size"].isNotNull()), start, step, lambda acc: acc["out"])


def let(value: Column, body) -> Column:
    """body of a value that is computed once: an expression repeats its columns, an array's element does not."""
    return F.transform(F.array(value), body)[0]


def upper_tail(z: Column) -> Column:
    """P(Z > z) of the normal law (rational approximation, error below 1e-7); z should be cheap."""
    #: Fixed values of the approximation of the normal law.
    b = (0.319381530, -0.356563782, 1.781477937, -1.821255978, 1.330274429)
    poly = lambda t: t * (b[0] + t * (b[1] + t * (b[2] + t * (b[3] + t * b[4]))))
    tail = F.exp(-z * z / 2) * 0.3989422804014327 * let(1 / (1 + 0.2316419 * F.abs(z)), poly)
    return let(tail, lambda x: F.when(z >= 0, x).otherwise(1 - x))


def _sum(values: Column) -> Column:
    return F.aggregate(values, F.lit(0.0), lambda a, x: a + x)


def battery(token: Column) -> Column:
    """struct<encoding, p_uniform, p_runs, p_serial, p> of a candidate string."""
    encoding = F.when(token.rlike("^([0-9a-f]+|[0-9A-F]+)$"), "hex").when(token.rlike("^[A-Z2-7]+=*$"), "base32").otherwise("base64")

    def coded(enc: Column) -> Column:
        body = F.regexp_replace(F.translate(token, "-_", "+/"), "=+", "")
        body = F.when(enc == "hex", F.lower(body)).otherwise(body)
        alphabet = F.when(enc == "hex", ALPHABETS["hex"][0]).when(enc == "base32", ALPHABETS["base32"][0]).otherwise(ALPHABETS["base64"][0])
        k = F.when(enc == "hex", 16.0).when(enc == "base32", 32.0).otherwise(64.0)
        codes = F.transform(F.filter(F.split(body, ""), lambda c: c != ""), lambda c: (F.call_function("instr", alphabet, c) - 1).cast("double"))
        return F.struct(enc.alias("encoding"), codes.alias("codes"), k.alias("k"))

    def counted(s: Column) -> Column:
        codes, k = s["codes"], s["k"]
        same = F.aggregate(F.array_distinct(codes), F.lit(0.0), lambda a, c: a + F.pow(F.size(F.filter(codes, lambda x: x == c)).cast("double"), F.lit(2.0)))
        after, before = F.slice(codes, F.lit(2), F.size(codes) - 1), F.slice(codes, F.lit(1), F.size(codes) - 1)
        turns = _sum(F.zip_with(after, before, lambda a, b: ((a >= k / 2) != (b >= k / 2)).cast("double")))
        n1 = F.size(F.filter(codes, lambda c: c >= k / 2)).cast("double")
        n = F.size(codes).cast("double")
        return F.struct(s["encoding"].alias("encoding"), codes.alias("codes"), before.alias("before"), after.alias("after"), k.alias("k"), n.alias("n"), same.alias("same"), turns.alias("turns"), n1.alias("n1"), (_sum(codes) / n).alias("mean"), (1 + 2 * n1 * (n - n1) / n).alias("mean_runs"))

    def standardised(s: Column) -> Column:
        n, k, m, mean = s["n"], s["k"], s["mean_runs"], s["mean"]
        z_uniform = (k / n * s["same"] - n - (k - 1)) / F.sqrt(2 * (k - 1) * (n - 1) / n)
        var_runs = (m - 1) * (m - 2) / (n - 1)
        z_runs = F.when(var_runs > 0, (1 + s["turns"] - m) / F.sqrt(var_runs)).otherwise(F.lit(9.0))
        power = _sum(F.transform(s["codes"], lambda c: (c - mean) * (c - mean)))
        cross = _sum(F.zip_with(s["after"], s["before"], lambda a, b: (a - mean) * (b - mean)))
        serial = let(power, lambda v: F.when(v > 0, (cross / v + 1 / n) * F.sqrt(n)).otherwise(F.lit(9.0)))
        return F.struct(s["encoding"].alias("encoding"), z_uniform.alias("u"), F.abs(z_runs).alias("r"), F.abs(serial).alias("s"))

    def tested(s: Column) -> Column:
        return F.struct(s["encoding"].alias("encoding"), upper_tail(s["u"]).alias("p_uniform"), (2 * upper_tail(s["r"])).alias("p_runs"), (2 * upper_tail(s["s"])).alias("p_serial"))

    def combined(s: Column) -> Column:
        x = -(F.log(F.greatest(s["p_uniform"], F.lit(1e-30))) + F.log(F.greatest(s["p_runs"], F.lit(1e-30))) + F.log(F.greatest(s["p_serial"], F.lit(1e-30))))
        p = let(x, lambda h: F.least(F.lit(1.0), F.exp(-h) * (1 + h + h * h / 2)))
        return F.struct(s["encoding"].alias("encoding"), s["p_uniform"].alias("p_uniform"), s["p_runs"].alias("p_runs"), s["p_serial"].alias("p_serial"), p.alias("p"))

    return let(let(let(let(let(encoding, coded), counted), standardised), tested), combined)


def _overlaps(span: Column, others: Column) -> Column:
    return F.exists(others, lambda o: (o["start"] < span["end"]) & (span["start"] < o["end"]))


def scanned(docs: DataFrame, *, text_col: str = "text", base: str = "_base", found: str = "_candidates", dedicated: list[str] | None = None) -> DataFrame:
    """docs' columns (or the dedicated ones) with base spans and tested candidates."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    none = F.array().cast("array<struct<start:int,kind:int,end:int>>")
    low = F.when(text.rlike(r"(?i)(?:password|passwd|secret|token|api_?key)"), spans(text, ASSIGN, 0, 2, 8)).otherwise(none)
    key = F.when(F.contains(text, F.lit("AKIA")), spans(text, ACCESS, 1, 0, 16)).otherwise(none)
    hexes = F.when(text.rlike(HEX), spans(text, HEX, 2, 0, 32)).otherwise(none)
    runs = F.when(text.rlike(CANDIDATE), spans(text, CANDIDATE, 3, 0, 20)).otherwise(none)
    names = docs.columns if dedicated is None else dedicated
    body, open_ = free_name(docs, "_scan_text"), free_name(docs, "_runs")
    raw = docs.select(*[F.col(c) for c in names], text.alias(body), F.array_sort(F.concat(low, key, hexes)).alias(base), runs.alias(open_))
    token = lambda s: F.substring(F.col(body), s["start"] + 1, s["end"] - s["start"])

    def tested(s: Column) -> Column:
        size = s["end"] - s["start"]
        band = F.when(size <= BANDS[0], 0).when(size <= BANDS[1], 1).otherwise(2)
        return F.struct(s["start"].alias("start"), s["kind"].alias("kind"), s["end"].alias("end"), band.alias("band"), class_of(battery(token(s))["p"]).alias("class"))

    free = F.filter(open_, lambda s: token(s).rlike("[0-9]") & ~_overlaps(s, F.col(base)))
    return raw.withColumn(open_, free).select(*names, base, F.transform(open_, tested).alias(found))


def class_of(p: Column) -> Column:
    """The class of a p-value: the higher, the smaller the value."""
    return F.least(F.lit(CLASSES), F.floor(-10 * F.log10(F.greatest(p, F.lit(1e-30))))).cast("int")


def declared_to(counts: dict[int, int], rate: float = FALSE_RATE) -> int:
    """The class up to which (exclusive) strings are declared random, from the number of candidates in each class."""
    random = (sum(n for c, n in counts.items() if c < SURE) + PRESUMED) / (1 - 10 ** (-SURE / 10))
    declared, out = 0, 0
    for c in sorted(c for c in counts if c < NEVER):
        declared += counts[c]
        true = min(declared, random * (1 - 10 ** (-(c + 1) / 10)))
        if c < SURE or declared - true <= rate * declared:
            out = c + 1
    return out


def declared_by_band(table: DataFrame, found: str, rate: float = FALSE_RATE) -> dict[int, int]:
    """declared_to of each length band, over all candidates of the corpus."""
    counts = table.select(F.explode(found).alias("c")).groupBy("c.band", "c.class").count().collect()  # at most 3 x (CLASSES + 1) rows
    return {band: declared_to({r["class"]: r["count"] for r in counts if r["band"] == band}, rate) for band in range(len(BANDS) + 1)}


def with_spans(docs: DataFrame, *, text_col: str = "text", columns: list[str] | None = None, rate: float = FALSE_RATE) -> tuple[DataFrame, str, str]:
    """A written table of docs' columns with base spans and all spans; names of these two columns."""
    base, found, every = (free_name(docs, x) for x in ("_base", "_candidates", "_spans"))
    table = saved(scanned(docs, text_col=text_col, base=base, found=found, dedicated=columns), "secrets")
    limit = F.create_map(*[F.lit(x) for b, c in declared_by_band(table, found, rate).items() for x in (b, c)])
    kept = F.filter(found, lambda c: c["class"] < F.element_at(limit, c["band"]))
    plain = F.transform(kept, lambda c: F.struct(c["start"].alias("start"), c["kind"].alias("kind"), c["end"].alias("end")))
    return table.withColumn(every, F.array_sort(F.concat(base, plain))).drop(found), base, every


def joined(column: str) -> Column:
    """kind:start:end of all spans, comma-joined."""
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(column, lambda s: F.concat_ws(":", F.get(names, s["kind"]), s["start"], s["end"])), ",")


def secret_spans(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", rate: float = FALSE_RATE) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans and n_random of every row of docs."""
    src = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    table, base, every = with_spans(src, columns=["doc_id"], rate=rate)
    count = lambda col, k: F.size(F.filter(col, lambda s: s["kind"] == k)).cast("long")
    return table.select("doc_id", *[count(base, k).alias(f"n_{KINDS[k]}") for k in range(3)], F.sha2(joined(base), 256).alias("base_sha256"), joined(every).alias("spans"), count(every, 3).alias("n_random"))


def redact_secrets(docs: DataFrame, *, text_col: str = "text", size_col: str | None = "n_chars", rate: float = FALSE_RATE) -> DataFrame:
    """docs with every secret span replaced by its kind in brackets; texts without spans stay as they are.

    A column of that name with the text's length is brought up to date where the text has changed.
    """
    table, _, every = with_spans(docs, text_col=text_col, rate=rate)
    names = F.array(*[F.lit(k) for k in KINDS])
    text = F.col(text_col)

    def step(acc: Column, s: Column) -> Column:
        gap = F.substring(text, acc["at"] + 1, F.greatest(F.lit(0), s["start"] - acc["at"]))
        fresh = s["start"] >= acc["at"]
        out = F.when(fresh, F.concat(acc["out"], F.array(gap, F.concat(F.lit("["), F.get(names, s["kind"]), F.lit("]"))))).otherwise(acc["out"])
        return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), out.alias("out"))

    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("out"))
    rest = lambda acc: F.concat(F.array_join(acc["out"], ""), F.substring(text, acc["at"] + 1, F.length(text)))
    new = F.when(F.size(every) > 0, F.aggregate(every, start, step, rest)).otherwise(text)
    out = table.withColumn(text_col, new)
    if size_col and size_col in docs.columns:
        kind = docs.schema[size_col].dataType
        out = out.withColumn(size_col, F.when(F.size(every) > 0, F.length(text_col).cast(kind)).otherwise(F.col(size_col)))
    return out.select(*docs.columns)
