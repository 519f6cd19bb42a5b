"""Secret scans with multipart credential linking.

Three strong kinds are reported wherever they stand: assignments, access identifiers and long hex strings.  Weak
parts (short assigned values, account names, high-variety opaque words, endpoints) mean nothing alone.  A weak
candidate is reported only if parts of complementary roles (identifier, secret, endpoint) lie in its scope: the join
of each part's interval, widened by ``reach`` code points and cut at blank lines, with the other parts' intervals.
The join is a sweep over the parts in order, so a document with n parts costs n log n and no pairs are made.

Defined results: null text counts as empty; empty text gives no spans; equal spans of different kinds stay apart,
in the order of ``KINDS``; every input row gives one row.
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_left, bisect_right

import pyarrow as pa
from pyspark.sql import DataFrame

from .common import texts_of

#: Words that name a secret.
NAMES = ("password", "passwd", "secret", "token", "api_key", "apikey")
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")  # runs are maximal, so shorter ones fail without shifting others
ACCOUNT = re.compile(r"""\b(?:user(?:name)?|login|account|client_id|key_id)["']?\x20*[:=]\x20*["']?([A-Za-z0-9@_.-]{2,})""", re.IGNORECASE | re.ASCII)
OPAQUE = re.compile(r"(?<![A-Za-z0-9+/_=-])(?=[A-Za-z+/_=-]*[0-9])[A-Za-z0-9+/_=-]{16,}(?![A-Za-z0-9+/_=-])")
ENDPOINT = re.compile(r"\b(?:https?|ftp|ssh|jdbc:[a-z]+|postgres(?:ql)?|mysql|mongodb|redis|amqp)://[^\s\"'<>]+")
KINDS = ("assign", "access", "hex", "weak_assign", "account", "opaque", "endpoint")
BASE = KINDS[:3]
ROLE = {"assign": "secret", "access": "id", "hex": "secret", "weak_assign": "secret", "account": "id", "opaque": "secret", "endpoint": "endpoint"}
BLANK = re.compile(r"\n[\x20\t\r]*\n")


def parts_of(text: str) -> list[tuple[int, int, str]]:
    """Strong and weak parts as (start, end, kind), code points."""
    low = text.lower()
    found = []
    if any(x in low for x in NAMES):
        for m in ASSIGN.finditer(text):
            found.append((m.start(), m.end(), "assign" if len(m[2]) >= 6 else "weak_assign"))
    if "AKIA" in text:
        found += [(m.start(), m.end(), "access") for m in ACCESS.finditer(text) if m.end() - m.start() >= 20]
    found += [(m.start(), m.end(), "hex") for m in HEX.finditer(text)]
    if any(x in low for x in ("user", "login", "account", "client_id", "key_id")):
        found += [(m.start(), m.end(), "account") for m in ACCOUNT.finditer(text)]
    if "://" in text:
        found += [(m.start(), m.end(), "endpoint") for m in ENDPOINT.finditer(text)]
    if found:  # an opaque word is of use only beside another part
        found += [(m.start(), m.end(), "opaque") for m in OPAQUE.finditer(text) if mixed(m[0])]
    return found


def mixed(word: str) -> bool:
    """Upper and lower case and digits, and no more than a third of one character."""
    return any(map(str.isupper, word)) and any(map(str.islower, word)) and any(map(str.isdigit, word)) and max(map(word.count, set(word))) * 3 <= len(word)


def link(text: str, parts: list[tuple[int, int, str]], reach: int = 200) -> list[tuple[int, int, str]]:
    """All strong parts, and the weak ones that complementary parts stand beside in their scope."""
    weak = [p for p in parts if p[2] not in BASE]
    kept = [p for p in parts if p[2] in BASE]
    if weak:
        walls = [m.start() for m in BLANK.finditer(text)]
        by_role: dict[str, list[tuple[int, int]]] = {}
        for start, end, kind in sorted(parts):
            by_role.setdefault(ROLE[kind], []).append((start, end))
        starts = {r: [x[0] for x in v] for r, v in by_role.items()}
        widest = {r: max(e - s for s, e in v) for r, v in by_role.items()}

        def beside(role: str, low: int, high: int, own: tuple[int, int]) -> bool:
            if role not in by_role:
                return False
            i, j = bisect_left(starts[role], low - widest[role]), bisect_right(starts[role], high)
            return any(e > low and (e <= own[0] or s >= own[1]) for s, e in by_role[role][i:j])

        for start, end, kind in weak:
            w = bisect_right(walls, start)
            low = max(start - reach, walls[w - 1] if w else 0)
            high = min(end + reach, walls[w] if w < len(walls) else len(text))
            others = {r for r in ("id", "secret", "endpoint") if r != ROLE[kind] and beside(r, low, high, (start, end))}
            #: An endpoint needs both an identifier and a secret; an identifier or secret needs each other.
            if others >= ({"id", "secret"} if kind == "endpoint" else {"secret"} if ROLE[kind] == "id" else {"id"}):
                kept.append((start, end, kind))
    return sorted(kept, key=lambda p: (p[0], KINDS.index(p[2])))


def scan(text: str | None, reach: int = 200) -> list[tuple[int, int, str]]:
    return link(text, parts, reach) if text and (parts := parts_of(text)) else []


def joined(spans) -> str:
    return ",".join(f"{kind}:{start}:{end}" for start, end, kind in spans)


def redact(text: str | None, spans) -> str | None:
    """The text with each span replaced by its kind in angle brackets; overlapping spans become one."""
    if not spans:
        return text
    out, at = [], 0
    for start, end, kind in spans:
        if start >= at:
            out += [text[at:start], f"<{kind}>"]
        at = max(at, end)
    return "".join([*out, text[at:]])


def secret_spans(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", reach: int = 200) -> DataFrame:
    """(id, spans array<struct<kind,start,end>>, redacted) for each row; one pass, no shuffle.

    ``redacted`` is null where nothing was found, so unchanged texts aren't copied.
    """
    kind = docs.schema[id_col].dataType.simpleString()
    one = pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())])

    def find(batches):
        for batch in batches:
            rows, clean = [], []
            for text in texts_of(batch, text_col):
                found = scan(text, reach)
                rows.append([{"kind": k, "start": s, "end": e} for s, e, k in found])
                clean.append(redact(text, found) if found else None)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(rows, pa.list_(one)), pa.array(clean, pa.string())],
                names=[id_col, "spans", "redacted"],
            )

    return docs.select(id_col, text_col).mapInArrow(find, f"`{id_col}` {kind}, spans array<struct<kind:string,start:long,end:long>>, redacted string")


def sha256_of(spans) -> str:
    return hashlib.sha256(joined(spans).encode()).hexdigest()


def redacted(docs: DataFrame, text_col: str = "text", length_col: str = "n_chars", reach: int = 200) -> DataFrame:
    """The rows of ``docs`` with every span replaced; ``length_col``, where there is one, follows changed texts."""

    def clean(batches):
        for batch in batches:
            cols, names = list(batch.columns), batch.schema.names
            new, same = [], []
            for text in texts_of(batch, text_col):
                new.append(redact(text, scan(text, reach)))
                same.append(new[-1] == text)
            cols[names.index(text_col)] = pa.array(new, batch.schema.field(text_col).type)
            if length_col in names:
                old = cols[names.index(length_col)].to_pylist()
                cols[names.index(length_col)] = pa.array([n if x else len(y) for n, x, y in zip(old, same, new, strict=True)], batch.schema.field(length_col).type)
            yield pa.RecordBatch.from_arrays(cols, names=names)

    return docs.mapInArrow(clean, docs.schema)
