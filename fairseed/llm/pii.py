"""Personal data by regular expressions, checksum validators and context words. Built-in functions only.

Regular expressions propose spans; validators (Luhn for cards, mod 97 for account numbers, ranges for
addresses, digit counts for phones) confirm them; words near a span move its score. Spans of the four
base kinds that pass their validator are always reported; spans of the added kinds are reported when
their score reaches ``THRESHOLD``.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

THRESHOLD = 0.5
#: Characters before a span that are searched for context words.
CONTEXT = 40
SPAN = "array<struct<start:int,rank:int,kind:string,stop:int,score:double>>"
#: Texts are cut into pieces of so many characters, so that a place is found without a walk from the start.
PIECE = 8192
#: Matches that one fold adds up.
BLOCK = 256
BASE = ("email", "ip", "card", "phone")


@dataclass(frozen=True)
class Kind:
    name: str
    #: Java regular expression; possessive forms of the usual ones, so that none backtracks over a long run.
    pattern: str
    #: a cheap test that a text must pass to be searched
    hint: str
    score: float
    words: str = ""
    #: characters that a match of the pattern takes; its first group, which looks ahead, is the text to search. 0: all that matched
    takes: int = 0


#: The patterns of the four base kinds match just what the contract's patterns match.
KINDS = (
    Kind("email", r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++", "@", 1.0),
    Kind("ip", r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++", ".", 1.0),
    Kind("card", r"[0-9](?:[\x20-]?[0-9])++", "", 1.0),
    Kind("phone", r"\+[0-9][\x20().0-9-]+[0-9]", "+", 1.0),
    Kind("iban", r"\b(?=([A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]){11,30}+[\s\S]?))[A-Z]{2}[0-9]{2}", "", 0.7, r"(?i)\b(iban|account|konto|compte|cuenta)\b", 4),
    Kind("access_key", r"\b(?:AKIA|ASIA)[A-Z0-9]{16}\b", "IA", 0.8, r"(?i)\b(key|aws|access)\b"),
    Kind("secret", r"(?i)\b(?:password|passwd|secret|api_?key|token)[=:][^\s]{8,}+", "", 0.6, r"(?i)\b(login|user|auth)\b"),
    Kind("tax_id", r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])", "-", 0.3, r"(?i)\b(ssn|social|security|tax)\b"),
)


def _digits(x: Column) -> Column:
    return F.regexp_replace(x, "[^0-9]", "")


def luhn(number: Column) -> Column:
    """Whether the digits of ``number`` pass Luhn's check."""
    d = F.reverse(_digits(number))
    at = F.sequence(F.lit(1), F.greatest(F.length(d), F.lit(1)))

    def one(i: Column) -> Column:
        v = F.coalesce(d.substr(i, F.lit(1)).try_cast("int"), F.lit(0))
        return F.when(i % 2 == 1, v).otherwise(F.when(v > 4, 2 * v - 9).otherwise(2 * v))

    return F.aggregate(at, F.lit(0), lambda s, i: s + one(i)) % 10 == 0


def mod97(account: Column) -> Column:
    """Whether an account number, its first four characters moved to the end and letters read as 10 to 35, leaves 1."""
    s = F.regexp_replace(account, " ", "")
    t = F.concat(F.substr(s, F.lit(5)), F.substr(s, F.lit(1), F.lit(4)))

    def step(r: Column, c: Column) -> Column:
        v = F.when(c.rlike("[0-9]"), c.try_cast("int")).otherwise(F.ascii(c) - 55)
        return F.when(v > 9, r * 100 + v).otherwise(r * 10 + v) % 97

    return F.aggregate(F.filter(F.split(t, ""), lambda c: c != ""), F.lit(0), step) == 1


def account(ahead: Column) -> Column:
    """The longest beginning of ``ahead`` that ends at the end of a word, has 15 to 34 characters without blanks and passes mod 97; null if none does."""

    def ends(i: Column) -> Column:
        head = F.substr(ahead, F.lit(1), i)
        return F.substr(ahead, i, F.lit(2)).rlike(r"^[A-Z0-9]\b") & F.length(F.regexp_replace(head, " ", "")).between(15, 34) & mod97(head)

    return F.substr(ahead, F.lit(1), F.array_max(F.filter(F.sequence(F.lit(15), F.length(ahead)), ends)))


def _running(df: DataFrame, values: dict[str, Column], op: Callable[[Column, Column], Column]) -> DataFrame:
    """Replace each named array of numbers from 0 up by its running sums or maxima, by blocks and then over the blocks.

    A fold copies its state at every step and a lambda evaluates again what it takes from outside, unless that is a column
    of the row. So arrays are columns before a lambda looks into them (the optimizer doesn't inline what is mentioned
    twice), and no fold gathers more than a block or one number for each block."""
    df = df.withColumns(values)

    def scanned(items: Column, get: Callable[[Column], Column]) -> Column:
        zero = F.struct(F.lit(0).alias("last"), F.array().cast("array<int>").alias("out"))

        def step(acc: Column, x: Column) -> Column:
            now = op(acc["last"], get(x))
            return F.struct(now.alias("last"), F.array_append(acc["out"], now).alias("out"))

        return F.aggregate(items, zero, step)

    def blocks(name: str) -> Column:
        n = F.size(name)
        some = F.transform(F.sequence(F.lit(0), F.floor((n - 1) / BLOCK).cast("int")), lambda b: scanned(F.sequence(b * BLOCK, F.least(b * BLOCK + BLOCK, n) - 1), lambda i: F.get(F.col(name), i)))
        return F.when(n > 0, some).otherwise(F.array().cast("array<struct<last:int,out:array<int>>>"))

    df = df.withColumns({name: blocks(name) for name in values})

    def whole(name: str) -> Column:
        before = F.concat(F.array(F.lit(0)), scanned(F.col(name), lambda b: b["last"])["out"])
        return F.flatten(F.zip_with(F.col(name), F.slice(before, F.lit(1), F.size(name)), lambda b, o: F.transform(b["out"], lambda x: op(x, o))))

    return df.withColumns({name: whole(name) for name in values})


def _sum(a: Column, b: Column) -> Column:
    return (a + b).cast("int")


def _max(a: Column, b: Column) -> Column:
    return F.greatest(a, b)


def _between(pieces: Column, a: Column, b: Column) -> Column:
    """Characters a to b of a text given as pieces of PIECE characters."""
    first = F.floor(a / PIECE).cast("int")
    over = F.transform(F.sequence(first, F.floor(b / PIECE).cast("int")), lambda k: F.get(pieces, k))
    return F.substr(F.array_join(over, ""), a - first * PIECE + 1, b - a)


def _valid(kind: str, m: Column) -> Column:
    n = F.length(_digits(m))
    if kind == "ip":
        return m.rlike(r"^0*(?:25[0-5]|2[0-4][0-9]|1?[0-9]{1,2})(?:\.0*(?:25[0-5]|2[0-4][0-9]|1?[0-9]{1,2})){3}$")
    if kind == "card":
        return n.between(12, 19) & luhn(m)
    if kind == "phone":
        return n.between(9, 15)
    if kind == "iban":
        return m.isNotNull()
    return F.lit(True)


def _span(rank: int, kind: Kind, i: Column) -> Column:
    """The i-th candidate of a kind as a span."""
    m, at = F.get(F.col(f"_m{rank}"), i), F.get(F.col(f"_p{rank}"), i)
    score = F.lit(kind.score)
    if kind.words:
        score = score + F.when(_between(F.col("_pieces"), F.greatest(at - CONTEXT, F.lit(0)), at).rlike(kind.words), 0.3).otherwise(0.0)
    return F.struct(at.alias("start"), F.lit(rank).alias("rank"), F.lit(kind.name).alias("kind"), (at + F.length(m)).alias("stop"), F.when(_valid(kind.name, m), score).otherwise(0.0).alias("score"))


def find_spans(docs: DataFrame, text: str = "text") -> DataFrame:
    """Add ``_text`` (null: empty), ``_pieces`` of it, and ``_spans``, sorted by start and then by kind as listed in KINDS.

    The work is linear in the text and its matches but for one number per BLOCK matches."""
    out = docs.withColumn("_text", F.coalesce(F.col(text), F.lit("")))
    ranks, none = range(len(KINDS)), F.array().cast("array<string>")
    hit = [F.col("_text").contains(k.hint) if k.hint else F.lit(True) for k in KINDS]
    out = out.withColumns({f"_m{r}": F.when(hit[r], F.regexp_extract_all("_text", F.lit(k.pattern), F.lit(1 if k.takes else 0))).otherwise(none) for r, k in enumerate(KINDS)})

    def steps(r: int, k: Kind) -> Column:
        """From the end of one match to the start of the next, with the match before; the last goes to the end."""
        gaps = F.transform(F.split("_text", k.pattern, -1), F.length)
        taken = F.transform(F.col(f"_m{r}"), lambda m: F.lit(k.takes) if k.takes else F.length(m))
        return F.when(F.size(f"_m{r}") > 0, F.zip_with(gaps, F.concat(F.array(F.lit(0)), taken), _sum)).otherwise(F.array().cast("array<int>"))

    out = _running(out, {f"_p{r}": steps(r, k) for r, k in enumerate(KINDS)}, _sum)
    some = F.lit(False)
    for r in ranks:
        some = some | (F.size(f"_m{r}") > 0)
    more = {"_pieces": F.when(some, F.regexp_extract_all("_text", F.lit(f"(?s).{{1,{PIECE}}}"), F.lit(0))).otherwise(none)}
    out = out.withColumns(more | {f"_m{r}": F.transform(F.col(f"_m{r}"), account) for r, k in enumerate(KINDS) if k.takes})

    def spans(r: int, k: Kind) -> Column:
        all_ = F.transform(F.sequence(F.lit(0), F.size(f"_m{r}") - 1), lambda i: _span(r, k, i))
        return F.when(F.size(f"_m{r}") > 0, F.filter(all_, lambda s: s["score"] >= THRESHOLD).cast(SPAN)).otherwise(F.array().cast(SPAN))

    out = out.withColumns({f"_m{r}": spans(r, k) for r, k in enumerate(KINDS)}).drop(*[f"_p{r}" for r in ranks])
    ahead = {f"_p{r}": F.transform(F.col(f"_m{r}"), lambda s: s["stop"]) for r, k in enumerate(KINDS) if k.takes}
    out = _running(out, ahead, _max)

    def apart(r: int) -> Column:
        """Without the spans that start inside an earlier one."""
        return F.filter(F.col(f"_m{r}"), lambda s, i: (i == 0) | (s["start"] >= F.get(F.col(f"_p{r}"), i - 1)))

    all_ = F.concat(*[apart(r) if k.takes else F.col(f"_m{r}") for r, k in enumerate(KINDS)])
    return out.withColumn("_spans", F.sort_array(all_)).drop(*[f"_m{r}" for r in ranks], *ahead)


def _joined(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"], s["stop"])), ",")


def detect(docs: DataFrame) -> DataFrame:
    """Return doc_id, counts of the base kinds, base_sha256 and spans for every row of ``docs(doc_id, text)``.

    Offsets are code points from 0, ends exclusive. A null or empty text has no span (the hash is that
    of the empty string). Rows are independent: repeated ids and nulls pass through; an empty table
    gives an empty result; other columns are ignored, whatever their names."""
    out = find_spans(docs.select("doc_id", "text")).select("doc_id", "_spans")
    base = F.filter("_spans", lambda s: s["rank"] < len(BASE))

    def count_of(kind: str) -> Column:
        return F.size(F.filter("_spans", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")

    return out.select("doc_id", *[count_of(k) for k in BASE], F.sha2(_joined(base).cast("binary"), 256).alias("base_sha256"), _joined(F.col("_spans")).alias("spans"))


def redact(docs: DataFrame) -> DataFrame:
    """Replace each span by its kind in brackets; spans that overlap are replaced together by the kind of the first.

    All columns of ``docs`` stay; ``n_chars`` is set anew if there is one. Null texts stay null; repeated rows are
    treated alike, and an empty table gives an empty result."""
    out = _running(find_spans(docs), {"_stop": F.transform("_spans", lambda s: s["stop"])}, _max)
    before = lambda i: F.when(i > 0, F.get(F.col("_stop"), i - 1)).otherwise(0)
    start = lambda i: F.get(F.col("_spans"), i)["start"]
    heads = F.filter(F.sequence(F.lit(0), F.size("_spans") - 1), lambda i: start(i) >= before(i))
    parts = F.transform(heads, lambda i: F.concat(_between(F.col("_pieces"), before(i), start(i)), F.lit("["), F.get(F.col("_spans"), i)["kind"], F.lit("]")))
    end = _between(F.col("_pieces"), F.get(F.col("_stop"), F.size("_stop") - 1), F.size("_pieces") * PIECE)
    out = out.withColumn("text", F.when(F.size("_spans") > 0, F.concat(F.array_join(parts, ""), end)).otherwise(F.col("text")))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.coalesce(F.length("text"), F.lit(0)).cast("long"))
    return out.select(*docs.columns)
