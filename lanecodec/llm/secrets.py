"""Secret scans with multipart credential linking, in DataFrame functions only.

Strong kinds are reported wherever they match. Weak kinds (account identifiers, keyless random strings, endpoints)
are reported only when a complementary part starts within ``scope`` code points of theirs with no blank line between.
The interval join runs inside the document's row over its parts sorted by start, each with the number of blank lines before
it: parts of one kind do not overlap and have a least length, so the scope bounds how many parts can start within it on either
side, and looking at that many neighbours is exact and linear in the parts. Redaction is linear in the text and its spans.

Defined results: null and empty texts have no spans; repeated rows give repeated rows; positions are code points, ends
exclusive; an empty table gives no rows; other columns pass through unread.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

from .common import let, offsets, pack


def any_case(pattern: str) -> str:
    return "".join(f"[{c.upper()}{c}]" if c.isalpha() else c for c in pattern)


_VALUE = r"""["']?\x20*[:=]\x20*["']?"""
ASSIGN = f"({any_case('password|passwd|secret|token|api_?key')}){_VALUE}([A-Za-z0-9+/_.=-]+)"
#: kind -> pattern, in the order in which spans of equal start are listed; the first three are strong.
KINDS = {
    "assign": ASSIGN,
    "access": "AKIA[A-Z0-9]{16,}",
    "hex": "[0-9a-f]{24,}",
    "ident": f"({any_case('access_?key_?id|client_?id|key_?id|user_?name|user|login|account')}){_VALUE}[A-Za-z0-9@._-]{{4,}}",
    "blob": "[A-Za-z0-9+/]{32,}={0,2}",
    "endpoint": r"""(https?|ftp|s3|gs|jdbc|postgres|postgresql|mysql|mongodb|redis|amqp|ssh)://[^\x20\x09-\x0D"'<>]+""",
}
STRONG = ("assign", "access", "hex")
#: weak kind -> the kinds that complement it.
COMPLEMENTS = {"ident": ("assign", "hex", "blob"), "blob": ("access", "ident"), "endpoint": ("assign", "access", "hex")}
SCOPE = 200
#: Least code points of a part of each kind, as listed.
LEAST = (12, 20, 24, 9, 32, 6)
MARK = "[SECRET]"
_BLANK = "\n\n+"
#: Code points of the pieces that a text is cut into, and of those that they are cut from.
_PIECE, _CHUNK = 1024, 65_536


def locate(text: Column, found: Column, pattern: str, kind: int) -> Column:
    """Spans of the matches ``found``: the pieces between them come from splitting at the same pattern."""
    empty = F.expr("cast(array() as array<struct<start:int,kind:int,end:int,value:string>>)")

    def spans(pieces: Column) -> Column:
        lengths = F.transform(found, lambda m, i: F.length(F.get(pieces, i)) + F.length(m))

        def build(starts: Column) -> Column:
            def one(m: Column, i: Column) -> Column:
                start = F.get(starts, i) + F.length(F.get(pieces, i))
                return F.struct(start.alias("start"), F.lit(kind).alias("kind"), (start + F.length(m)).alias("end"), m.alias("value"))

            return F.transform(found, one)

        return let(offsets(lengths), build)

    return F.when(F.size(found) > 0, let(F.split(text, pattern, -1), spans)).otherwise(empty)


def neighbours(scope: int) -> int:
    """Parts that can start within the scope on one side."""
    return sum(scope // n + 1 for n in LEAST)


def scan(docs: DataFrame, text: str = "text", scope: int = SCOPE) -> DataFrame:
    """(row, secret_spans): the document as a struct, and an array of (start, kind, end), by start and then by kind as listed in KINDS."""
    names = list(KINDS)
    body = F.coalesce(F.col(text).cast("string"), F.lit(""))
    rows = docs.select(pack(docs), *[F.regexp_extract_all(body, F.lit(p), F.lit(0)).alias(f"secret_found_{k}") for k, p in KINDS.items()])
    body = F.coalesce(F.col(f"row.{text}").cast("string"), F.lit(""))
    passes = {
        "assign": lambda x: F.length(F.regexp_extract(x["value"], ASSIGN, 2)) >= 6,
        "blob": lambda x: x["value"].rlike("[0-9]") & x["value"].rlike("[A-Z]") & x["value"].rlike("[a-z]"),
    }
    parts = []
    for i, k in enumerate(names):
        spans = locate(body, F.col(f"secret_found_{k}"), KINDS[k], i)
        parts.append(F.filter(spans, passes[k]) if k in passes else spans)
    slim = lambda x: F.struct(x["start"].alias("start"), x["kind"].alias("kind"), x["end"].alias("end"))
    rows = rows.withColumn("secret_parts", F.transform(F.concat(*parts), slim)).drop(*[f"secret_found_{k}" for k in names])

    # Blank lines are sorted in among the parts as kind -1; the number of those before a part is its paragraph.
    weak = {names.index(k): [names.index(c) for c in cs] for k, cs in COMPLEMENTS.items()}
    none = F.expr("cast(array() as array<struct<start:int,kind:int,end:int>>)")
    needed = (F.size("secret_parts") > 1) & F.exists("secret_parts", lambda x: x["kind"] >= len(STRONG))
    blank = F.when(needed, F.transform(locate(body, F.regexp_extract_all(body, F.lit(_BLANK), F.lit(0)), _BLANK, -1), slim)).otherwise(none)
    rows = rows.withColumn("secret_parts", F.array_sort(F.concat("secret_parts", blank)))
    paragraphs = offsets(F.transform("secret_parts", lambda x: F.when(x["kind"] < 0, F.lit(1)).otherwise(F.lit(0))))

    def numbered(before: Column) -> Column:
        def one(x: Column, i: Column) -> Column:
            return F.struct(x["start"].alias("start"), x["kind"].alias("kind"), x["end"].alias("end"), F.get(before, i).alias("paragraph"))

        return F.filter(F.transform("secret_parts", one), lambda x: x["kind"] >= 0)

    rows = rows.withColumn("secret_parts", let(paragraphs, numbered))
    side = neighbours(scope)
    found = F.col("secret_parts")

    def linked(x: Column, i: Column) -> Column:
        near = F.slice(found, F.greatest(i + 1 - side, F.lit(1)), 2 * side + 1)

        def joins(y: Column) -> Column:
            fits = F.lit(False)
            for k, cs in weak.items():
                fits = fits | ((x["kind"] == k) & y["kind"].isin(cs))
            return (F.abs(x["start"] - y["start"]) <= scope) & (x["paragraph"] == y["paragraph"]) & fits

        return (x["kind"] < len(STRONG)) | F.exists(near, joins)

    return rows.withColumn("secret_spans", F.transform(F.filter(found, linked), slim)).drop("secret_parts")


def _pieces(text: Column) -> Column:
    """The text in pieces of _PIECE code points, cut from chunks, as a cut costs the code points before it."""
    places = lambda size, step: F.sequence(F.lit(0), F.floor((size - 1) / step).cast("int"))

    def of(chunk: Column) -> Column:
        return F.transform(places(F.length(chunk), _PIECE), lambda i: chunk.substr(i * _PIECE + 1, F.lit(_PIECE)))

    return F.flatten(F.transform(F.transform(places(F.length(text), _CHUNK), lambda i: text.substr(i * _CHUNK + 1, F.lit(_CHUNK))), of))


def _cut(pieces: Column, start: Column, end: Column) -> Column:
    """Code points start to end of a text in pieces."""
    low, high = F.shiftright(start, 10), F.shiftright(end, 10)
    one = lambda i: F.coalesce(F.get(pieces, i), F.lit(""))
    first = one(low).substr(start - low * _PIECE + 1, F.lit(_PIECE))
    between = F.array_join(F.slice(pieces, low + 2, F.greatest(high - low - 1, F.lit(0))), "")
    last = one(high).substr(F.lit(1), end - high * _PIECE)
    return F.when(low == high, one(low).substr(start - low * _PIECE + 1, end - start)).otherwise(F.concat(first, between, last))


def redact(docs: DataFrame, text: str = "text", mark: str = MARK, size: str = "n_chars") -> DataFrame:
    """The documents with every maximal run of overlapping secret spans replaced by ``mark``; others stay as they are.

    Starts and ends are sorted together; a run begins at a start with no span open and ends where none is left. A column named
    as in ``size``, if there is one, follows the length of a changed text.
    """
    scanned = scan(docs, text)
    spans, whole = F.col("secret_spans"), F.col(f"row.{text}")
    event = lambda at, step: F.struct(at.alias("at"), F.lit(step).alias("step"))  # noqa: E731  ends before starts of the same place
    events = F.array_sort(F.concat(F.transform(spans, lambda s: event(s["start"], 1)), F.transform(spans, lambda s: event(s["end"], -1))))

    def clean(found: Column) -> Column:
        def bounds(open_: Column) -> Column:
            at = lambda wanted: F.transform(F.filter(F.transform(found, lambda e, i: F.struct(e["at"].alias("at"), e["step"].alias("step"), F.get(open_, i).alias("open"))), wanted), lambda e: e["at"])
            starts = at(lambda e: (e["step"] == 1) & (e["open"] == 0))
            ends = at(lambda e: (e["step"] == -1) & (e["open"] == 1))
            return let(F.struct(starts.alias("starts"), ends.alias("ends"), _pieces(whole).alias("pieces")), joined)

        def joined(x: Column) -> Column:
            gaps = F.transform(x["starts"], lambda s, i: F.concat(_cut(x["pieces"], F.coalesce(F.get(x["ends"], i - 1), F.lit(0)), s), F.lit(mark)))
            return F.concat(F.array_join(gaps, ""), _cut(x["pieces"], F.element_at(x["ends"], -1), F.length(whole)))

        return let(offsets(F.transform(found, lambda e: e["step"])), bounds)

    scanned = scanned.withColumn("clean", F.when(F.size(spans) > 0, let(events, clean)).otherwise(whole))
    changed = {text: F.col("clean")}
    if size in docs.columns:
        kind = docs.schema[size].dataType
        changed[size] = F.when(F.size(spans) > 0, F.length("clean").cast(kind)).otherwise(F.col(f"row.{size}"))
    return scanned.select(*[changed.get(c, F.col(f"row.`{c}`")).alias(c) for c in docs.columns])


def listing(spans: Column) -> Column:
    """kind:start:end of each span, joined by commas."""
    name = lambda s: F.element_at(F.array(*[F.lit(k) for k in KINDS]), s["kind"] + 1)
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", name(s), s["start"].cast("string"), s["end"].cast("string"))), ",")
