"""Lines that repeat an earlier line, exactly or with one edit, in DataFrame functions alone.

Lines are ordered by document and place. A line that holds a word goes if an earlier line of the corpus is equal, or if
both have `least_chars` characters and an edit distance of at most `max_edits` (0 or 1), whether or not the earlier line
stays itself: one edit makes another word of a short line, but hardly another statement of a long one.

The neighbours of a line are found by its deletion neighbourhood, from coarse to fine. First one half of the line is
deleted and what is left is hashed with the length: an edit lies in one half, so that two neighbours share a key, the
longer of them with the length of the shorter. Only lines that share such a key with a different line go on: pieces of
`PIECE` characters are deleted in turn in the same way, and of the pieces that are shared every single character.
Lines with equal variants of one place differ in that character alone; a line that equals another one's variant lacks
one character. So the earliest line of each variant is known by a sum over its key, whatever the number of lines that
share it, without pairs. At last the edit distance of each line and the earliest neighbour found for it is verified on
their texts.

Defined results: null texts stay null; lines without a word are never removed, nor do they remove others; documents
that have lost lines and hold no word any more are dropped by dedup(). Rows with equal id and text are one document and
all get the same result; rows that share an id alone are documents of their own, ordered by their texts' hash; a null id
sorts first. Texts and lines of any length are compared whole; an empty table gives an empty result. Other columns stay
as they are (marked() replaces n_lines and n_removed). Ids are integers.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from relrank.llm.common import staged

LEAST_CHARS = 20
PIECE = 48
#: Stands for a null id.
NO_ID = -(2**62)
#: A list of hashes up to this length may be broadcast.
BROADCAST_LINES = 200_000
_WORD = "[^\\x20\\x09-\\x0D]"


def _hash(*parts: Column) -> tuple[Column, Column]:
    """128 bits, as two longs."""
    return F.xxhash64(*parts), F.xxhash64(F.lit(7), *parts)


def _document(key: Column, text: Column) -> tuple[Column, Column]:
    """What tells documents apart: the id and 31 bits of the text's hash."""
    return F.coalesce(key.cast("long"), F.lit(NO_ID)).alias("id"), F.pmod(F.xxhash64(text), F.lit(2**31)).alias("th")


def _lines(docs: DataFrame, key: str, text: str) -> DataFrame:
    """One row for each line with a word: id, th, no, line."""
    whole = docs.filter(F.col(text).isNotNull()).select(*_document(docs[key], docs[text]), F.posexplode(F.split(text, "\n")).alias("no", "line"))
    return whole.filter(F.col("line").rlike(_WORD))


def _place() -> Column:
    """A line's place in the corpus's order as one number: hash aggregation can keep its least value."""
    big = lambda c: c.cast("decimal(38,0)")
    return big(F.col("id")) * F.lit(2**62).cast("decimal(19,0)") + big(F.col("th") * F.lit(2**31) + F.col("no"))


def _half_keys() -> dict[str, Column]:
    """Keys of what is left after the deletion of a half; as long as the line itself, and as a line one shorter.
    The second half of n characters begins after the first n / 2."""
    out, length = {}, F.char_length("line")
    for name, n in (("own", length), ("less", length - 1)):
        half = F.floor(n / 2).cast("int")
        out[f"{name}_head"] = F.xxhash64(F.lit(1), n, F.substring(F.col("line"), F.lit(1), half))
        out[f"{name}_tail"] = F.xxhash64(F.lit(2), n, F.right(F.col("line"), n - half))
    return out


def _distinct(lines: DataFrame) -> DataFrame:
    """One row for each different line: h, g (its hash), first (least place), n (characters), keys of its halves."""
    h, g = _hash(F.col("line"))
    keys = _half_keys()
    by = lines.select(h.alias("h"), g.alias("g"), _place().alias("place"), F.char_length("line").alias("n"), *[c.alias(k) for k, c in keys.items()]).groupBy("h", "g")
    return by.agg(F.min("place").alias("first"), F.first("n").alias("n"), *[F.first(k).alias(k) for k in keys])


def _pieces(texts: DataFrame) -> DataFrame:
    """For each piece of each line: h, g, first, less (1 if the key is that of a line one shorter), the key (p, q) of
    what is left without the piece, and the piece."""
    line, length = F.col("line"), F.char_length("line")

    def of(less: int) -> Column:
        n = length - less

        def piece(j: Column) -> Column:
            low = j * PIECE
            after = n - F.least(low + PIECE, n)
            around = (n, j, F.substring(line, F.lit(1), low), F.right(line, after))
            p, q = _hash(*around)
            return F.struct(F.lit(less).alias("less"), p.alias("p"), q.alias("q"), F.substring(line, low + 1, length - low - after).alias("piece"))

        return F.transform(F.sequence(F.lit(0), F.floor((F.greatest(n, F.lit(1)) - 1) / PIECE).cast("int")), piece)

    return texts.select("h", "g", "first", F.explode(F.concat(of(0), of(1))).alias("v")).select("h", "g", "first", "v.*")


def _variants(pieces: DataFrame) -> DataFrame:
    """h, g, first, kind and key (k, m) of the pieces' variants. Kind 0 is the piece itself, 1 the piece without one
    character (of the lines that are one longer), 2 the piece without the character at a place that is named."""
    piece, n, around = F.col("piece"), F.char_length("piece"), (F.col("p"), F.col("q"))

    def variant(kind: int, *parts: Column) -> Column:
        k, m = _hash(*around, *parts)
        return F.struct(F.lit(kind).alias("kind"), k.alias("k"), m.alias("m"))

    rest = lambda i: F.concat(F.substring(piece, F.lit(1), i), F.substring(piece, i + 2, n))
    each = F.sequence(F.lit(0), F.greatest(n, F.lit(1)) - 1)
    same = F.concat(F.array(variant(0, F.lit(0), piece)), F.transform(each, lambda i: variant(2, F.lit(3), i, rest(i))))
    lacking = F.transform(each, lambda i: variant(1, F.lit(0), rest(i)))
    return pieces.select("h", "g", "first", F.explode(F.when(F.col("less") == 0, same).otherwise(lacking)).alias("v")).select("h", "g", "first", "v.*")


def _near(lines: DataFrame, distinct: DataFrame) -> DataFrame:
    """h, g and the least place of an earlier line with one edit, for the distinct lines that have one."""
    keys = list(_half_keys())
    spread = distinct.select("h", "g", F.explode(F.array(*keys)).alias("key"))
    shared = spread.groupBy("key").agg(F.min("h").alias("x"), F.max("h").alias("y")).filter(F.col("x") != F.col("y")).select("key")
    again = staged(spread.join(shared, "key", "left_semi").select("h", "g").distinct())
    if again.isEmpty():
        return distinct.filter(F.lit(False)).select("h", "g", F.col("first").alias("near"))
    h, g = _hash(F.col("line"))
    few = F.broadcast(again) if again.count() <= BROADCAST_LINES else again
    texts = lines.select(h.alias("h"), g.alias("g"), "line", _place().alias("place")).join(few, ["h", "g"], "left_semi")
    texts = staged(texts.groupBy("h", "g").agg(F.min("place").alias("first"), F.first("line").alias("line")))
    pieces = _pieces(texts)
    met = pieces.groupBy("p", "q").agg(F.min("h").alias("x"), F.max("h").alias("y")).filter(F.col("x") != F.col("y")).select("p", "q")
    v = _variants(staged(pieces.join(met, ["p", "q"], "left_semi")))
    of_kind = lambda k: F.min(F.when(F.col("kind") == k, F.col("first"))).alias(f"kind{k}")
    best = v.groupBy("k", "m").agg(of_kind(0), of_kind(1), of_kind(2), F.count("*").alias("n")).filter(F.col("n") > 1).drop("n")
    least = F.when(F.col("kind") == 0, F.col("kind1")).when(F.col("kind") == 1, F.col("kind0")).otherwise(F.col("kind2"))
    met = v.join(best, ["k", "m"]).groupBy("h", "g", "first").agg(F.min(least).alias("near")).filter(F.col("near") < F.col("first"))
    found = met.join(texts.select("h", "g", "line"), ["h", "g"]).join(texts.select(F.col("first").alias("near"), F.col("line").alias("earlier")), "near")
    return found.filter(F.levenshtein("line", "earlier", 1).between(0, 1)).select("h", "g", "near")


def kept_lines(docs: DataFrame, key: str = "doc_id", text: str = "text", max_edits: int = 1, least_chars: int = LEAST_CHARS) -> DataFrame:
    """id and th (id and text hash of a document) with `stay`, the numbers of those of its lines with a word that stay."""
    if max_edits not in (0, 1):
        raise ValueError("max_edits is 0 or 1")
    lines = _lines(docs, key, text)
    distinct = staged(_distinct(lines))
    stay = distinct.select("h", "g", "first")
    if max_edits:
        stay = stay.join(_near(lines.filter(F.char_length("line") >= least_chars), distinct.filter(F.col("n") >= least_chars)), ["h", "g"], "left_anti")
    low = F.pmod("first", F.lit(2**62).cast("decimal(19,0)"))
    parts = stay.select("first", low.alias("low")).select(F.expr(f"(first - low) div {2**62}BD").alias("id"), F.col("low").cast("long").alias("low"))
    parts = parts.select("id", F.shiftright("low", 31).alias("th"), F.col("low").bitwiseAND(F.lit(2**31 - 1)).cast("int").alias("no"))
    return parts.groupBy("id", "th").agg(F.collect_set("no").alias("stay"))


def marked(docs: DataFrame, key: str = "doc_id", text: str = "text", max_edits: int = 1, least_chars: int = LEAST_CHARS) -> DataFrame:
    """The columns of `docs`, the text being what is left of it, with n_lines and n_removed."""
    kept = kept_lines(docs, key, text, max_edits, least_chars)
    whole = docs.select(F.struct(*docs.columns).alias("_row"), *_document(docs[key], docs[text]))
    joined = whole.join(kept.hint("shuffle_hash"), ["id", "th"], "left")
    lines = F.split(F.coalesce(F.col("_row")[text], F.lit("")), "\n")

    def left(p: Column) -> Column:
        free = F.filter(F.transform(p["l"], lambda x, i: F.when(~x.rlike(_WORD), i)), lambda i: i.isNotNull())
        at = F.filter(F.array_sort(F.array_union(p["s"], free)), lambda i: i < F.size(p["l"]))
        return F.struct(F.size(p["l"]).cast("long").alias("n"), F.transform(at, lambda i: F.get(p["l"], i)).alias("left"))

    told = F.get(F.transform(F.array(F.struct(lines.alias("l"), F.coalesce("stay", F.array().cast("array<int>")).alias("s"))), left), 0)
    out = joined.select("_row", told.alias("_told"))
    some = F.col("_row")[text].isNotNull()
    others = [c for c in docs.columns if c not in ("n_lines", "n_removed")]
    columns = [F.when(some, F.array_join("_told.left", "\n")).alias(c) if c == text else F.col("_row")[c].alias(c) for c in others]
    return out.select(*columns, F.when(some, F.col("_told.n")).otherwise(0).alias("n_lines"), F.when(some, F.col("_told.n") - F.size("_told.left")).otherwise(0).cast("long").alias("n_removed"))


def dedup(docs: DataFrame, key: str = "doc_id", text: str = "text", max_edits: int = 1, least_chars: int = LEAST_CHARS) -> DataFrame:
    """The documents with what is left of their text; those that have lost lines and hold no word any more are dropped."""
    whole = docs.select(F.col(key).alias("_key"), F.col(text).alias("_text"), F.struct(*docs.columns).alias("_row"))
    out = marked(whole, "_key", "_text", max_edits, least_chars).filter((F.col("n_removed") == 0) | F.col("_text").rlike(_WORD))
    return out.select(*[F.col("_text").alias(c) if c == text else F.col("_row")[c].alias(c) for c in docs.columns])
