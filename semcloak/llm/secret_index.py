"""Secret scan through a trigram index.

From each rule's regular expression a Boolean query over lower-cased trigrams is derived: a sequence needs all
of its literal parts' trigrams, an alternation any of its branches', optional parts nothing. Rows come in
segments of about a chunk of bytes; for each segment the postings (trigram -> rows) of all trigrams that any query
names are built in one vectorised pass, queries intersect and unite postings, and only the remaining rows are
matched. A rule whose query is empty has no mandatory trigram and scans every row in full: the run-length rule
by a vectorised pass over all bytes that finds the rows with long enough runs, any other by matching.

Base kinds: assign, access, hex. Further rules add spans of their own kinds. Matches are the leftmost
non-overlapping ones of the pattern; those that fail a rule's length test are dropped afterwards.

Cases: null and empty texts have no spans; texts are scanned whole; repeated rows and null ids are kept as they
are; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
import re._constants as rc
import re._parser as rp
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semcloak.llm import bytescan as bs
from semcloak.llm.common import table


def _either_case(word: str) -> str:
    return "".join(f"[{c.lower()}{c.upper()}]" if c.isalpha() else c for c in word)


@dataclass(frozen=True)
class Rule:
    kind: str
    pattern: str
    group: int = 0
    least: int = 0  # characters of the group
    base: bool = False
    run: str = ""  # set where the pattern is a run of these characters


_KEYWORDS = "|".join(_either_case(w) for w in ("password", "passwd", "secret", "token")) + "|" + _either_case("api") + "_?" + _either_case("key")
RULES = (
    Rule("assign", rf"""({_KEYWORDS})["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 8, True),
    Rule("access", r"AKIA[A-Z0-9]+", 0, 16, True),
    Rule("hex", r"[0-9a-f]+", 0, 32, True, "0123456789abcdef"),
    Rule("private_key", r"-----BEGIN [A-Z ]*PRIVATE KEY-----"),
    Rule("forge_token", r"gh[pousr]_[A-Za-z0-9]+", 0, 40),
    Rule("chat_token", r"xox[abprs]-[A-Za-z0-9-]+", 0, 20),
    Rule("web_token", r"eyJ[A-Za-z0-9_-]+\.eyJ[A-Za-z0-9_-]+\.[A-Za-z0-9_-]+", 0, 40),
)

# A query is True (no condition), or ("and" | "or", frozenset of queries and trigrams).
Query = object


def _join(op: str, parts: list) -> Query:
    if op == "or" and any(p is True for p in parts):
        return True
    parts = [p for p in parts if p is not True]
    if not parts:
        return True
    return parts[0] if len(set(parts)) == 1 else (op, frozenset(parts))


def _strings(texts: set[str]) -> Query:
    """What a row holding one of these strings must hold."""
    return _join("or", [_join("and", [t[i : i + 3] for i in range(len(t) - 2)]) for t in texts])


_MOST = 64


def _walk(tree) -> tuple[set[str] | None, Query]:
    """(all strings the part can be, or None if too many; query) for a parsed part, lower-cased."""
    exact: set[str] | None = {""}
    parts: list = []

    held: set[str] = {""}  # literal text that ends here
    for op, arg in tree:
        sub: set[str] | None = None
        query: Query = True
        if op is rc.LITERAL:
            sub = {chr(arg).lower()}
        elif op is rc.IN:
            chars: set[str] | None = set()
            for kind, x in arg:
                if kind is rc.LITERAL:
                    chars.add(chr(x).lower())
                elif kind is rc.RANGE and x[1] - x[0] < 4:
                    chars |= {chr(c).lower() for c in range(x[0], x[1] + 1)}
                else:
                    chars = None
                    break
            sub = chars if chars is not None and len(chars) <= 8 else None
        elif op is rc.SUBPATTERN:
            sub, query = _walk(arg[3])
        elif op is rc.BRANCH:
            each = [_walk(b) for b in arg[1]]
            if all(s is not None for s, _ in each):
                sub = set().union(*(s for s, _ in each))
            query = _join("or", [_strings(s) if s is not None else q for s, q in each])
        elif op in (rc.MAX_REPEAT, rc.MIN_REPEAT):
            low, high, inner = arg
            got, q = _walk(inner)
            if (low, high) == (0, 1) and got is not None:
                sub = got | {""}
            elif low > 0:
                query = _strings(got) if got is not None else q
        joined = {a + b for a in held for b in sub} if sub is not None and len(held) * len(sub) <= _MOST else None
        if joined is not None:
            held = joined
            if query is not True:
                parts.append(query)
        else:
            parts.append(_strings(held))
            parts.append(query if sub is None else _strings(sub))
            held = {""}
            exact = None
    if exact is not None:
        return held, _strings(held)
    parts.append(_strings(held))
    return None, _join("and", parts)


def trigram_query(pattern: str) -> Query:
    """The Boolean trigram query that every text with a match satisfies."""
    exact, query = _walk(rp.parse(pattern))
    return _strings(exact) if exact is not None else query


def _named(query: Query) -> set[str]:
    if query is True:
        return set()
    return {query} if isinstance(query, str) else set().union(*(_named(q) for q in query[1]))


def _indexed(query: Query) -> Query:
    """The query without the trigrams that the index does not hold (those beyond ASCII): they ask for nothing."""
    if query is True or isinstance(query, str):
        return query if query is True or query.isascii() else True
    return _join(query[0], [_indexed(q) for q in query[1]])


def _rows(query: Query, postings: dict[str, np.ndarray], n: int) -> np.ndarray:
    """Mask of the rows that satisfy a query."""
    if query is True:
        return np.ones(n, bool)
    if isinstance(query, str):
        mask = np.zeros(n, bool)
        mask[postings.get(query, np.zeros(0, np.int64))] = True
        return mask
    masks = [_rows(q, postings, n) for q in query[1]]
    return np.logical_and.reduce(masks) if query[0] == "and" else np.logical_or.reduce(masks)


class Scanner:
    def __init__(self, rules: tuple[Rule, ...] = RULES):
        self.rules = rules
        self.compiled = [re.compile(r.pattern) for r in rules]
        self.queries = [_indexed(trigram_query(r.pattern)) for r in rules]
        names = sorted(set().union(*(_named(q) for q in self.queries)))
        self.names = names
        self.code_of = np.zeros(1 << 24, np.uint8 if len(names) < 255 else np.uint16)
        for k, t in enumerate(names):
            a, b, c = t.encode()
            self.code_of[a << 16 | b << 8 | c] = k + 1

    def postings(self, low: np.ndarray, rows: np.ndarray) -> dict[str, np.ndarray]:
        """Rows of each trigram of interest in lower-cased bytes; ``rows``: the rows' bounds."""
        if len(low) < 3:
            return {}
        x = low.astype(np.uint32)
        code = self.code_of[(x[:-2] << 16) | (x[1:-1] << 8) | x[2:]]
        at = np.flatnonzero(code)
        row = np.searchsorted(rows, at, "right") - 1
        inside = at + 3 <= rows[row + 1]
        pairs = np.unique((code[at][inside].astype(np.int64) << 32) | row[inside])
        kinds, row = pairs >> 32, pairs & 0xFFFFFFFF
        cut = np.searchsorted(kinds, np.arange(len(self.names) + 2))
        return {t: row[cut[k + 1] : cut[k + 2]] for k, t in enumerate(self.names)}

    def candidates(self, raw: np.ndarray, rows: np.ndarray) -> list[np.ndarray]:
        """Rows to verify, for each rule."""
        n = len(rows) - 1
        posts = self.postings(bs.LOWER[raw], rows)
        out = []
        for rule, query in zip(self.rules, self.queries, strict=True):
            if query is True and rule.run:
                out.append(np.flatnonzero(_long_runs(raw, rows, rule.run, rule.least)))
            else:
                out.append(np.flatnonzero(_rows(query, posts, n)))
        return out

    def spans(self, text: str, which: list[int]) -> list[tuple[int, int, int]]:
        """(start, rule, end) of the rules' matches, ordered."""
        found = []
        for k in which:
            rule = self.rules[k]
            for m in self.compiled[k].finditer(text):
                if len(m.group(rule.group)) >= rule.least:
                    found.append((m.start(), k, m.end()))
        return sorted(found)


def _long_runs(raw: np.ndarray, rows: np.ndarray, chars: str, least: int) -> np.ndarray:
    member = np.zeros(256, bool)
    member[np.frombuffer(chars.encode(), np.uint8)] = True
    inside = np.zeros(len(raw) + 2, bool)
    inside[1:-1] = member[raw]
    edge = np.flatnonzero(inside[1:] != inside[:-1])
    start, end = edge[::2], edge[1::2]
    long = end - start >= least  # a run over a row's bound only adds a row to look at
    mask = np.zeros(len(rows) - 1, bool)
    if len(rows) > 1:
        first = np.searchsorted(rows, start[long], "right") - 1
        last = np.searchsorted(rows, end[long] - 1, "right") - 1
        for a, b in zip(first, last, strict=True):
            mask[a : b + 1] = True
    return mask


_scanner: list[Scanner] = []


def _scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    if not _scanner:
        _scanner.append(Scanner())
    sc = _scanner[0]
    kinds = [r.kind for r in sc.rules]
    base = [r.base for r in sc.rules]
    empty = hashlib.sha256(b"").hexdigest()
    names = ("n_assign", "n_access", "n_hex")
    for batch in batches:
        column = batch.column("text")
        buf, bounds, _ = bs.text_buffers(column)
        for i, j in bs.row_chunks(bounds):
            lo = int(bounds[i])
            raw, rows = buf[lo : int(bounds[j])], (bounds[i : j + 1] - lo).astype(np.int64)
            which: dict[int, list[int]] = {}
            for k, found in enumerate(sc.candidates(raw, rows)):
                for r in found.tolist():
                    which.setdefault(r, []).append(k)
            n = {c: np.zeros(j - i, np.int64) for c in names}
            sha, spans = [empty] * (j - i), [""] * (j - i)
            for r, rules in which.items():
                got = sc.spans(column[i + r].as_py() or "", rules)
                if got:
                    told = [f"{kinds[k]}:{s}:{e}" for s, k, e in got]
                    own = [t for t, (_, k, _) in zip(told, got, strict=True) if base[k]]
                    sha[r], spans[r] = hashlib.sha256(",".join(own).encode()).hexdigest(), ",".join(told)
                    for _, k, _ in got:
                        if base[k]:
                            n["n_" + kinds[k]][r] += 1
            yield bs.to_batches(
                pa.schema([("id", pa.int64()), *((c, pa.int64()) for c in names), ("base_sha256", pa.string()), ("spans", pa.string())]),
                {"id": batch.column("id").slice(i, j - i), **n, "base_sha256": sha, "spans": spans},
            )


def find_secrets(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_assign, n_access, n_hex, base_sha256, spans) of every row."""
    return docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text")).mapInArrow(_scan, "id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")


def redact(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows with every span replaced by its kind in angle brackets."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sc = Scanner()
        everything = list(range(len(sc.rules)))
        at = None
        for batch in batches:
            at = batch.schema.get_field_index(text_col)
            out = []
            for text in batch.column(at).to_pylist():
                if text:
                    end, parts = 0, []
                    for s, k, e in sc.spans(text, everything):
                        if s >= end:
                            parts += [text[end:s], f"<{sc.rules[k].kind}>"]
                        end = max(end, e)
                    text = "".join([*parts, text[end:]])
                out.append(text)
            yield pa.RecordBatch.from_arrays([pa.array(out, c.type) if i == at else c for i, c in enumerate(batch.columns)], schema=batch.schema)

    return docs.mapInArrow(run, docs.schema)


def op3_secret_index(spark, sf_dir: str) -> DataFrame:
    return find_secrets(table(spark, sf_dir, "documents")).withColumnRenamed("id", "doc_id")
