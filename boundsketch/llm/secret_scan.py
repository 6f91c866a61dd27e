"""Secret scans: plain patterns, and a randomness test battery for strings of unknown form.

Plain kinds are found by pattern. Every long run of encoding characters is also a candidate, and so are its parts between
separators (a path or a name may stand before the value); '=' ends a run unless it pads it. The encoding is
inferred from the characters in it, and three tests ask whether it could be uniform noise over that alphabet:
chi-squared of the character counts, runs above and below the middle of the alphabet, and the lag-one serial correlation. Fisher's method
combines their p-values.

Noise has uniform p-values, structure gathers near 0. For each encoding and length class, counted over the
whole corpus (small classes of an encoding together), the share of noise is estimated from the p-values above one half, and the lowest
threshold of 0.01 and more is taken at which structured strings make up at most ``rate`` of what is accepted, beyond what chance explains. The table of counts has at most
(encodings x length classes) rows; candidates themselves are written once to the shared folder.

All of it is column expressions. Offsets are code points, end exclusive.

Defined cases: a null or empty text has no spans; texts of any length are scanned whole; repeated rows are scanned one
by one (and count in the corpus figures as often as they occur); an empty table gives an empty result; other columns pass through ``redact``.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut, let, text_of

KINDS = ("assign", "access", "hex", "random")
# The patterns of the plain kinds and the least sizes of what they must hold.
ASSIGN = r"""(?:[pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{12,}"
HEX = r"[0-9a-f]{32,}"
#: A run of encoding characters; '=' belongs to it as padding at the end of a run only.
CANDIDATE = r"[A-Za-z0-9+/_-]{16,}(?:=+(?![A-Za-z0-9+/_=-]))?"
#: The shortest string that is tested, with padding. A run is tested whole and in the parts that these separate.
SHORTEST = 20
#: Strings without a digit are tested if they are letters of both cases; those of one case are words far more often than keys.
TESTABLE = r"[0-9].*[A-Za-z]|[A-Za-z].*[0-9]|^(?=[a-z]*[A-Z])(?=[A-Z]*[a-z])[A-Za-z]+=*$"
PARTS = (r"[A-Za-z0-9+/=]{16,}", r"[A-Za-z0-9+_=-]{16,}", r"[A-Za-z0-9]{16,}=*")
#: Characters in one array; longer strings are summed over such blocks, neighbours across their borders included.
BLOCK = 512
#: The lowest limit: one noise string in a hundred is below it. Length classes with fewer strings are counted together.
FLOOR, POOLED = 0.01, 100

LOWER_HEX, UPPER_HEX = "0123456789abcdef", "0123456789ABCDEF"
BASE32 = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
ALNUM = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"
#: Encodings from the narrowest to the widest: name, pattern, alphabet.
ENCODINGS = (
    ("digits", "^[0-9]+$", "0123456789"),
    ("hex", "^[0-9a-f]+$", LOWER_HEX),
    ("upper_hex", "^[0-9A-F]+$", UPPER_HEX),
    ("base32", "^[A-Z2-7]+=*$", BASE32),
    ("letters", "^[A-Za-z]+$", ALNUM[:52]),
    ("alnum", "^[A-Za-z0-9]+$", ALNUM),
    ("base64", "^[A-Za-z0-9+/]+=*$", ALNUM + "+/"),
    ("base64url", "^[A-Za-z0-9_-]+=*$", ALNUM + "-_"),
)


def running_starts(sizes: Column, block: int = 256) -> Column:
    """Exclusive prefix sums of an array of ints, by blocks, so that long arrays stay cheap."""

    def push(a: Column, x: Column) -> Column:
        return F.struct((a["at"] + x).alias("at"), F.array_append(a["out"], a["at"]).alias("out"))

    def starts(values: Column, first: Column) -> Column:
        zero = F.struct(first.cast("int").alias("at"), F.array().cast("array<int>").alias("out"))
        return F.aggregate(values, zero, push, lambda a: a["out"])

    def blocks(whole: Column) -> Column:
        cut_up = F.transform(F.sequence(F.lit(1), F.size(whole), F.lit(block)), lambda k: F.slice(whole, k, F.lit(block)))

        def joined(parts: Column) -> Column:
            totals = F.transform(parts, lambda p: F.aggregate(p, F.lit(0), lambda a, x: a + x))
            return let(starts(totals, F.lit(0)), lambda offset: F.flatten(F.transform(parts, lambda p, k: starts(p, F.get(offset, k)))))

        return let(cut_up, joined)

    return let(sizes, lambda v: F.when(F.size(v) == 0, F.array().cast("array<int>")).when(F.size(v) <= block, starts(v, F.lit(0))).otherwise(blocks(v)))


def located(text: Column, pattern: str) -> Column:
    """array<struct<s, e, hit>> of the leftmost non-overlapping matches.

    Splitting gives the gaps between the matches that extraction gives, so running sums of both lengths are the offsets.
    """
    none = F.array().cast("array<struct<s:int,e:int,hit:string>>")

    def place(hits: Column) -> Column:
        gaps = F.transform(F.split(text, pattern, -1), lambda g: F.char_length(g))

        def with_gaps(gap: Column) -> Column:
            steps = F.transform(hits, lambda h, i: F.get(gap, i) + F.char_length(h))
            return let(
                running_starts(steps),
                lambda at: F.transform(hits, lambda h, i: F.struct((F.get(at, i) + F.get(gap, i)).alias("s"), (F.get(at, i) + F.get(gap, i) + F.char_length(h)).alias("e"), h.alias("hit"))),
            )

        return let(gaps, with_gaps)

    return let(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), lambda hits: F.when(F.size(hits) == 0, none).otherwise(place(hits)))


def spans_of(found: Column, kind: str) -> Column:
    return F.transform(found, lambda x: F.struct(x["s"].alias("s"), F.lit(KINDS.index(kind)).alias("k"), x["e"].alias("e")))


def plain_spans(text: Column) -> Column:
    """A struct of span arrays: assign, access, hex."""
    assigned = F.filter(located(text, ASSIGN), lambda x: F.char_length(F.regexp_extract(x["hit"], ASSIGN, 1)) >= 8)
    none = F.array().cast("array<struct<s:int,k:int,e:int>>")
    return F.struct(
        spans_of(assigned, "assign").alias("assign"),
        F.when(F.contains(text, F.lit("AKIA")), spans_of(located(text, ACCESS), "access")).otherwise(none).alias("access"),
        spans_of(located(text, HEX), "hex").alias("hex"),
    )


def normal_tail(z: Column) -> Column:
    """P(Z > z), by a rational approximation of the error function (error below 2e-7)."""
    x = F.abs(z) / math.sqrt(2)
    t = 1 / (1 + 0.3275911 * x)
    poly = t * (0.254829592 + t * (-0.284496736 + t * (1.421413741 + t * (-1.453152027 + t * 1.061405429))))
    tail = poly * F.exp(-x * x) / 2
    return F.when(z >= 0, tail).otherwise(1 - tail)


def _clip(p: Column) -> Column:
    return F.greatest(F.lit(1e-15), F.least(F.lit(1.0), p))


def battery(body: Column, alphabet: Column) -> Column:
    """Fisher's combination of the three p-values under uniform noise over ``alphabet``, over all characters."""
    n, k = F.char_length(body).cast("double"), F.char_length(alphabet).cast("double")

    def chars(text: Column) -> Column:
        return F.filter(F.split(text, ""), lambda c: c != "")

    def add(a: Column, v: Column) -> Column:
        turned = (a["before"] >= k / 2) != (v >= k / 2)
        return F.struct(
            F.coalesce(a["first"], v).alias("first"),
            v.alias("before"),
            (a["total"] + v).alias("total"),
            (a["squares"] + v * v).alias("squares"),
            (a["lagged"] + F.coalesce(a["before"] * v, F.lit(0.0))).alias("lagged"),
            (a["high"] + F.when(v >= k / 2, 1.0).otherwise(0.0)).alias("high"),
            (a["changes"] + F.when(turned, 1.0).otherwise(0.0)).alias("changes"),
        )

    def tests(a: Column) -> Column:
        counts = F.transform(chars(alphabet), lambda c: n - F.char_length(F.replace(body, c, F.lit(""))))
        chi = F.aggregate(counts, F.lit(0.0), lambda t, c: t + c * c) * k / n - n
        z_chi = (chi - (k - 1)) / F.sqrt(2 * (k - 1) * (n - 1) / n)
        high, low = a["high"], n - a["high"]
        expected = 2 * high * low / n + 1
        spread = F.sqrt(2 * high * low * (2 * high * low - n) / (n * n * (n - 1)))
        z_runs = F.when(spread > 0, (a["changes"] + 1 - expected) / spread).otherwise(F.lit(8.0))
        mean = a["total"] / n
        centred = a["squares"] - n * mean * mean
        lagged = a["lagged"] - mean * (2 * a["total"] - a["first"] - a["before"]) + (n - 1) * mean * mean
        serial = F.when(centred > 1e-6, lagged / centred).otherwise(F.lit(1.0))
        z_serial = (serial + 1 / n) * F.sqrt(n)
        p_chi, p_runs, p_serial = normal_tail(z_chi), 2 * normal_tail(F.abs(z_runs)), 2 * normal_tail(F.abs(z_serial))
        half = -(F.log(_clip(p_chi)) + F.log(_clip(p_runs)) + F.log(_clip(p_serial)))
        return let(half, lambda h: F.exp(-h) * (1 + h + h * h / 2))

    def over(a: Column, block: Column) -> Column:
        return F.aggregate(F.transform(chars(block), lambda c: (F.instr(alphabet, c) - 1).cast("double")), a, add)

    nothing, nought = F.lit(None).cast("double"), F.lit(0.0)
    zero = F.struct(nothing.alias("first"), nothing.alias("before"), *(nought.alias(x) for x in ("total", "squares", "lagged", "high", "changes")))
    blocks = F.regexp_extract_all(body, F.lit(f".{{1,{BLOCK}}}"), F.lit(0))
    return let(F.aggregate(blocks, zero, over), tests)


def encoding_of(body: Column) -> Column:
    """The index of the narrowest encoding that fits; null for digits alone and for mixtures."""
    case = None
    for k, (name, pattern, _) in enumerate(ENCODINGS):
        value = F.lit(None).cast("int") if name == "digits" else F.lit(k)
        case = F.when(F.rlike(body, F.lit(pattern)), value) if case is None else case.when(F.rlike(body, F.lit(pattern)), value)
    return case


def candidates(text: Column) -> Column:
    """array<array<struct<s, e, enc, len_class, p>>>: by run, the whole and its parts."""
    alphabets = F.array(*(F.lit(a) for _, _, a in ENCODINGS))

    def pieces(x: Column) -> Column:
        """The run and the parts of it; the same part counts once."""
        parts = (F.transform(located(x["hit"], p), lambda y: F.struct((x["s"] + y["s"]).alias("s"), (x["s"] + y["e"]).alias("e"), y["hit"].alias("hit"))) for p in PARTS)
        return F.when(F.rlike(x["hit"], F.lit("[/_+-]")), F.array_distinct(F.concat(F.array(x), *parts))).otherwise(F.array(x))

    def known(found: Column) -> Column:
        sized = F.filter(found, lambda x: (F.char_length(x["hit"]) >= SHORTEST) & F.rlike(x["hit"], F.lit(TESTABLE)))
        return F.filter(F.transform(sized, lambda x: F.struct(x["s"].alias("s"), x["e"].alias("e"), F.rtrim(x["hit"], F.lit("=")).alias("body"), encoding_of(x["hit"]).alias("enc"))), lambda x: x["enc"].isNotNull() & (F.char_length(x["body"]) >= 16))

    def tested(x: Column) -> Column:
        size = F.char_length(x["body"])
        p = let(x["body"], lambda b: battery(b, F.get(alphabets, x["enc"])))
        return F.struct(x["s"].alias("s"), x["e"].alias("e"), x["enc"].alias("enc"), F.floor(F.log2(size) * 2).cast("int").alias("len_class"), p.alias("p"))

    runs = F.transform(F.filter(located(text, CANDIDATE), lambda x: F.char_length(x["hit"]) >= SHORTEST), lambda x: F.transform(known(pieces(x)), tested))
    return F.filter(runs, lambda r: F.size(r) > 0)


def scan(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """key, plain (struct of span arrays) and candidates, written once; the texts stay behind."""
    body = text_of(text)
    return cut(docs.select(F.col(key), plain_spans(body).alias("plain"), candidates(body).alias("candidates")))


def lowest_limit(bins: list[int], steps: int, rate: float) -> float:
    """The lowest of all limits at which structured strings are at most ``rate`` of what is accepted, but for chance.

    ``bins`` counts p-values: below 0.01, the rest of the first step, then one step each. Noise is twice the count
    above one half; chance is what pure noise exceeds in one case of twenty.
    """
    above, noise = 0, sum(bins[steps // 2 + 1 :])
    best = 0.5
    for k in range(len(bins) - 1, 0, -1):
        above += bins[k]
        limit = max(FLOOR, (k - 1) / steps)
        if limit < 0.5 and above - 2 * noise * (1 - limit) <= rate * above + 1.645 * math.sqrt(above * (1 - 2 * limit)):
            best = limit
    return best


def thresholds(scanned: DataFrame, rate: float = 0.05, steps: int = 20) -> dict[tuple[int, int], float]:
    """The least p-value to accept, by encoding and length class; counts cover all candidates.

    Classes of one encoding with fewer than ``POOLED`` strings are counted together.
    """
    step = F.least(F.lit(steps - 1), F.floor(F.col("c.p") * steps)) + 1
    each = scanned.select(F.explode(F.flatten("candidates")).alias("c")).select("c.enc", "c.len_class", F.when(F.col("c.p") < FLOOR, 0).otherwise(step).cast("int").alias("bin"))
    tally: dict[tuple[int, int], list[int]] = {}
    for r in each.groupBy("enc", "len_class", "bin").count().collect():  # at most encodings x length classes x (steps + 1) rows
        tally.setdefault((r["enc"], r["len_class"]), [0] * (steps + 1))[r["bin"]] += r["count"]
    pools: dict[int, list[int]] = {}
    for (enc, _), bins in tally.items():
        if sum(bins) < POOLED:
            pools[enc] = [x + y for x, y in zip(pools.get(enc, [0] * (steps + 1)), bins, strict=True)]
    return {(enc, size): lowest_limit(bins if sum(bins) >= POOLED else pools[enc], steps, rate) for (enc, size), bins in tally.items()}


def accepted(found: Column, limits: dict[tuple[int, int], float]) -> Column:
    """array<struct<s, e>> of the strings that pass; those of one run that overlap are one."""
    if not limits:
        return F.array().cast("array<struct<s:int,e:int>>")
    table = F.create_map(*(v for (enc, size), p in sorted(limits.items()) for v in (F.lit(enc * 1000 + size), F.lit(float(p)))))

    def merged(run: Column) -> Column:
        passed = F.filter(run, lambda x: x["p"] >= F.coalesce(F.try_element_at(table, x["enc"] * 1000 + x["len_class"]), F.lit(2.0)))
        spans = F.array_sort(F.transform(passed, lambda x: F.struct(x["s"].alias("s"), x["e"].alias("e"))))

        def step(a: Column, x: Column) -> Column:
            apart = F.struct(F.array_append(a["out"], a["last"]).alias("out"), x.alias("last"))
            return F.when(x["s"] >= a["last"]["e"], apart).otherwise(F.struct(a["out"].alias("out"), F.struct(a["last"]["s"].alias("s"), F.greatest(a["last"]["e"], x["e"]).alias("e")).alias("last")))

        def joined(v: Column) -> Column:
            zero = F.struct(F.array().cast("array<struct<s:int,e:int>>").alias("out"), F.element_at(v, 1).alias("last"))
            return F.aggregate(F.slice(v, F.lit(2), F.size(v)), zero, step, lambda a: F.array_append(a["out"], a["last"]))

        return let(spans, lambda v: F.when(F.size(v) <= 1, v).otherwise(joined(v)))

    return F.flatten(F.transform(found, merged))


def all_spans(plain: Column, found: Column, limits: dict[tuple[int, int], float]) -> Column:
    """(plain spans, plain and accepted random spans), each sorted; random spans that touch a plain one are left out."""

    def add(base: Column) -> Column:
        fresh = F.filter(accepted(found, limits), lambda x: ~F.exists(base, lambda b: (b["s"] < x["e"]) & (x["s"] < b["e"])))
        return F.struct(F.sort_array(base).alias("base"), F.sort_array(F.concat(base, spans_of(fresh, "random"))).alias("all"))

    return let(F.concat(plain["assign"], plain["access"], plain["hex"]), add)


def listed(spans: Column) -> Column:
    names = F.array(*(F.lit(k) for k in KINDS))
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", F.get(names, x["k"]), x["s"], x["e"])), ",")


def scan_secrets(docs: DataFrame, key: str = "doc_id", text: str = "text", rate: float = 0.05) -> DataFrame:
    """Per document: n_assign, n_access, n_hex, n_random, base_sha256, spans (text) and found (structs)."""
    scanned = scan(docs, key, text)
    limits = thresholds(scanned, rate)
    both = scanned.select(key, "plain", all_spans(F.col("plain"), F.col("candidates"), limits).alias("x"))
    return both.select(
        key,
        *(F.size(f"plain.{k}").cast("long").alias(f"n_{k}") for k in KINDS[:3]),
        (F.size("x.all") - F.size("x.base")).cast("long").alias("n_random"),
        F.sha2(listed(F.col("x.base")), 256).alias("base_sha256"),
        listed(F.col("x.all")).alias("spans"),
        F.col("x.all").alias("found"),
    )


def redact(docs: DataFrame, text: str = "text", rate: float = 0.05, mark: str = "[SECRET]") -> DataFrame:
    """``docs`` with every secret replaced by ``mark``; the same rows and columns.

    The corpus figures come from a first pass; the second finds the spans anew beside each text, so no join on keys is needed.
    """
    body = text_of(text)
    limits = thresholds(scan(docs.select(F.lit(1).alias("__one"), F.col(text).alias("__body")), "__one", "__body"), rate)

    def cut_out(t: Column, spans: Column) -> Column:
        def step(a: Column, x: Column) -> Column:
            fresh = F.when(x["s"] >= a["at"], F.concat(F.substring(t, a["at"] + 1, x["s"] - a["at"]), F.lit(mark))).otherwise(F.lit(""))
            return F.struct(F.greatest(a["at"], x["e"]).alias("at"), F.concat(a["out"], fresh).alias("out"))

        start = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))
        return F.aggregate(spans, start, step, lambda a: F.concat(a["out"], F.substring(t, a["at"] + 1, F.char_length(t))))

    spans = let(body, lambda t: all_spans(plain_spans(t), candidates(t), limits)["all"])
    clean = docs.withColumn("__spans", spans).withColumn(text, F.when(F.size("__spans") == 0, F.col(text)).otherwise(cut_out(body, F.col("__spans"))))
    return clean.select(*docs.columns)
