"""Secret scans: fixed patterns, and formats inferred from labelled credentials.

The credentials that the fixed patterns name are told apart by length and kinds of characters;
each such format is a probabilistic automaton, learned by merging compatible states of its
prefix tree (frequencies compared with Hoeffding's bound). So are the ordinary tokens, by kinds
of characters. Every token of a text, whatever it looks like, is scored by its likelihood under
the formats against that under ordinary tokens.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..operators.scratch import cut
from .common import batch, table

KINDS = ("assign", "access", "hex", "format")
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{32,}")
#: All that may be a credential.
TOKEN = re.compile(r"(?<![A-Za-z0-9+/_=-])[A-Za-z0-9+/_=-]{8,}(?![A-Za-z0-9+/_=-])")
LETTERS = 67  # characters of a token, and its end
NAMES = ("password", "passwd", "secret", "token", "apikey", "api_key")
NAME = re.compile("passw|secret|token|api")
PLAIN = b"ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-"
#: UTF-8 bytes: those of no token become blanks; those of tokens their kind.
BLANKS = bytes(c if c in PLAIN else 32 for c in range(256))
SYMBOLS = bytes(97 if 97 <= c <= 122 else 65 if 65 <= c <= 90 else 48 if 48 <= c <= 57 else c for c in range(256))


def tokens(text: str) -> list[bytes]:
    """Longest runs of a token's characters, of any length, in order."""
    return text.encode("utf-8", "surrogatepass").translate(BLANKS).split()


def assigns(text: str) -> list[re.Match]:
    """ASSIGN's matches, looked for only where one of its names stands."""
    low = text.encode("utf-8", "surrogatepass").lower().decode("utf-8", "surrogatepass")  # A-Z alone, so that places stay
    found: list[re.Match] = []
    if any(n in low for n in NAMES):
        for n in NAME.finditer(low):
            if (not found or n.start() >= found[-1].end()) and (m := ASSIGN.match(text, n.start())):
                found.append(m)
    return found


def base_spans(text: str, runs: list[bytes] | None = None, named: list[re.Match] | None = None) -> list[tuple[int, int, str]]:
    """(start, end, kind) of the fixed patterns: leftmost, non-overlapping for each kind; too short matches drop. runs, named: tokens(text) and assigns(text), if known."""
    found = [(m.start(), m.end(), "assign") for m in (assigns(text) if named is None else named) if len(m[2]) >= 8]
    if "AKIA" in text:
        found += [(m.start(), m.end(), "access") for m in ACCESS.finditer(text) if m.end() - m.start() >= 16]
    if any(len(r) >= 32 for r in (tokens(text) if runs is None else runs)):
        found += [(m.start(), m.end(), "hex") for m in HEX.finditer(text)]
    return sorted(found, key=lambda s: (s[0], KINDS.index(s[2])))


def symbol(c: str) -> str:
    """Kind of a character: lower, upper, digit, or the character itself."""
    return "a" if "a" <= c <= "z" else "A" if "A" <= c <= "Z" else "0" if "0" <= c <= "9" else c


def kinds(token: str) -> str:
    return "".join(sorted(set(map(symbol, token))))


def plain_kinds(token: bytes) -> str:
    """kinds of a token in bytes."""
    return bytes(sorted(set(token.translate(SYMBOLS)))).decode()


class Automaton:
    """A deterministic probabilistic automaton over characters."""

    def __init__(self, strings: list[str], alpha: float = 0.01):
        """strings: training set of any size, repeats count."""
        self.next: list[dict[str, int]] = [{}]
        self.pass_: list[dict[str, int]] = [{}]
        self.end: list[int] = [0]
        for s in strings:
            at = 0
            for c in s:
                self.pass_[at][c] = self.pass_[at].get(c, 0) + 1
                if c not in self.next[at]:
                    self.next[at][c] = len(self.next)
                    self.next.append({})
                    self.pass_.append({})
                    self.end.append(0)
                at = self.next[at][c]
            self.end[at] += 1
        self.alpha = alpha
        self.tables: tuple[np.ndarray, np.ndarray] | None = None
        self._merge_all()

    def _seen(self, q: int) -> int:
        return self.end[q] + sum(self.pass_[q].values())

    def _differ(self, f1: int, n1: int, f2: int, n2: int) -> bool:
        return abs(f1 / n1 - f2 / n2) > math.sqrt(0.5 * math.log(2 / self.alpha)) * (1 / math.sqrt(n1) + 1 / math.sqrt(n2))

    def _compatible(self, a: int, b: int) -> bool:
        todo = [(a, b)]
        while todo:
            p, q = todo.pop()
            n, m = self._seen(p), self._seen(q)
            if not n or not m:
                continue
            if self._differ(self.end[p], n, self.end[q], m):
                return False
            for c in {*self.pass_[p], *self.pass_[q]}:
                if self._differ(self.pass_[p].get(c, 0), n, self.pass_[q].get(c, 0), m):
                    return False
                if c in self.next[p] and c in self.next[q]:
                    todo.append((self.next[p][c], self.next[q][c]))
        return True

    def _fold(self, into: int, tree: int) -> None:
        """Add the tree below `tree` to the automaton at `into`."""
        todo = [(into, tree)]
        while todo:
            p, q = todo.pop()
            self.end[p] += self.end[q]
            for c, n in self.pass_[q].items():
                self.pass_[p][c] = self.pass_[p].get(c, 0) + n
            for c, r in self.next[q].items():
                if c in self.next[p]:
                    todo.append((self.next[p][c], r))
                else:
                    self.next[p][c] = r

    def _merge_all(self) -> None:
        red, known = [0], {0}
        while True:
            blue = min(((q, p, c) for p in red for c, q in self.next[p].items() if q not in known), default=None)
            if blue is None:
                break
            q, p, c = blue
            for r in red:
                if self._compatible(r, q):
                    self.next[p][c] = r
                    self._fold(r, q)
                    break
            else:
                red.append(q)
                known.add(q)
        keep = {q: i for i, q in enumerate(red)}
        self.next = [{c: keep[self.next[q][c]] for c in self.next[q]} for q in red]
        self.pass_, self.end = [self.pass_[q] for q in red], [self.end[q] for q in red]
        self.total = [self._seen(q) for q in range(len(red))]

    def log_likelihood(self, s: str, weight: float = 0.1) -> float:
        """Log-probability of the characters of s; each character counts `weight` more than it was seen. An unseen one leaves the state as it is."""
        q, total = 0, 0.0
        for c in s:
            total += math.log((self.pass_[q].get(c, 0) + weight) / (self.total[q] + weight * LETTERS))
            q = self.next[q].get(c, q)
        return total

    def log_likelihoods(self, chars: np.ndarray, weight: float = 0.1) -> np.ndarray:
        """log_likelihood of each row of ASCII codes, to the last bit: the same terms in the same order."""
        if self.tables is None:
            step, to = np.empty((len(self.next), 128)), np.repeat(np.arange(len(self.next), dtype=np.int32)[:, None], 128, axis=1)
            for q, (n, seen, total) in enumerate(zip(self.next, self.pass_, self.total)):
                step[q] = math.log(weight / (total + weight * LETTERS))
                for c in seen:
                    step[q, ord(c)] = math.log((seen[c] + weight) / (total + weight * LETTERS))
                for c, r in n.items():
                    to[q, ord(c)] = r
            self.tables = step, to
        step, to = self.tables
        q, total = np.zeros(len(chars), np.int32), np.zeros(len(chars))
        for c in chars.T:
            total += step[q, c]
            q = to[q, c]
        return total


class Formats:
    """Automata of credentials, one a format, against those of ordinary tokens, one a set of character kinds."""

    def __init__(self, labelled: dict[str, list[str]], ordinary: list[str], margin: float = 6.0, other_length: float = 1e-4):
        """Formats are learned from any number of credentials; few of them only give flat automata.

        Every second ordinary token is held out: the cut lies `margin` above the best score among
        those, and at least at the margin. Ordinary tokens of a format's length and kinds teach
        nothing, as they may be credentials without a label. other_length: how likely a format
        has a length that was never seen.
        """
        shapes: dict[tuple[int, str], list[str]] = {}
        for _, values in sorted(labelled.items()):
            for v in values:
                shapes.setdefault((len(v), kinds(v)), []).append(v)
        self.secret = [(n, Automaton(v)) for (n, _), v in sorted(shapes.items())]
        plain: dict[str, list[str]] = {}
        for v in sorted(ordinary):
            if (len(v), kinds(v)) not in shapes:
                plain.setdefault(kinds(v), []).append(v)
        self.ordinary = [Automaton(v[::2]) for _, v in sorted(plain.items())]
        self.other_length = math.log(other_length)
        self.held: dict[str, bool] = {}
        self.known: dict[bytes, bool] = {}
        self.cut = margin + max([0.0, *(self.score(t) for v in plain.values() for t in v[1::2])])

    def score(self, token: str) -> float:
        """Log-odds of the likeliest format against the likeliest ordinary automaton."""
        if not self.secret:
            return -math.inf
        flat = -len(token) * math.log(LETTERS)
        plain = max([flat, *(a.log_likelihood(token) for a in self.ordinary)])
        return max(a.log_likelihood(token) + (0.0 if n == len(token) else self.other_length) for n, a in self.secret) - plain

    def is_secret(self, token: str, most: int = 200_000) -> bool:
        """Whether the score passes the cut; a bounded number of answers is remembered."""
        if token not in self.held:
            if len(self.held) >= most:
                self.held.clear()
            self.held[token] = self.score(token) > self.cut
        return self.held[token]

    def secrets_of(self, found: set[bytes], most: int = 200_000) -> set[bytes]:
        """Those of the tokens that are secrets, as is_secret says; answers are remembered until there are `most`."""
        if not self.secret:
            return set()
        new = {t for t in found if t not in self.known}
        if new:
            if len(self.known) >= most:
                self.known.clear()
                new = found
            self.known.update(self._judge(new))
        return {t for t in found if self.known[t]}

    def _judge(self, found: set[bytes], together: int = 100_000) -> dict[bytes, bool]:
        """is_secret of each; the ordinary automata, which only lower a score, are asked where the flat likelihood leaves it above the cut."""
        lengths: dict[int, list[bytes]] = {}
        for t in found:
            lengths.setdefault(len(t), []).append(t)
        out = dict.fromkeys(found, False)
        for n, every in lengths.items():
            size = max(1, together // n)
            for at in range(0, len(every), size):
                part = every[at : at + size]
                chars, best = np.frombuffer(b"".join(part), np.uint8).reshape(-1, n), np.full(len(part), -math.inf)
                for m, a in self.secret:
                    best = np.maximum(best, a.log_likelihoods(chars) + (0.0 if m == n else self.other_length))
                for i in np.flatnonzero(best - -n * math.log(LETTERS) > self.cut):
                    out[part[i]] = self.is_secret(part[i].decode())
        return out


LABELLED = pa.schema([("kind", pa.string()), ("value", pa.string())])


def labelled(docs: DataFrame, text: str = "text") -> DataFrame:
    """Credentials that the fixed patterns name, and tokens that they leave (kind: their character kinds after a colon); repeats stay."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows, plain = set(), set()
            for t in b.column(0).to_pylist():
                if not t:
                    continue
                runs, named = tokens(t), assigns(t)
                spans = base_spans(t, runs, named)
                rows.update(("assign", m[2]) for m in named if len(m[2]) >= 8)
                rows.update((k, t[s:e]) for s, e, k in spans if k != "assign")
                if spans:
                    plain.update(m[0].encode() for m in TOKEN.finditer(t) if not any(s < m.end() and m.start() < e for s, e, _ in spans))
                else:
                    plain.update(r for r in runs if len(r) >= 8)
            rows.update((f":{plain_kinds(v)}", v.decode()) for v in plain)
            yield batch(LABELLED, *(zip(*rows) if rows else [[], []]))

    return docs.select(text).mapInArrow(run, "kind string, value string")


def train(docs: DataFrame, text: str = "text", sample: int = 600, plain: int = 400, **kw) -> Formats:
    """Formats from the distinct values that come first by a hash: `sample` of each kind of credential, `plain` ordinary tokens of each set of character kinds.

    All documents are read. Empty table, null texts and texts without credentials: no formats,
    so that nothing is added to the fixed patterns. Repeats count once. Other columns play no part.
    """
    found = cut(labelled(docs, text).distinct())
    order = F.row_number().over(W.partitionBy("kind").orderBy(F.xxhash64("value"), "value"))
    rows = found.withColumn("r", order).where(F.col("r") <= F.when(F.col("kind").startswith(":"), plain).otherwise(sample)).where(F.col("r") <= max(sample, plain)).select("kind", "value")  # ranks beyond the sample are dropped before the shuffle
    values: dict[str, list[str]] = {}
    for r in rows.collect():
        values.setdefault(r.kind, []).append(r.value)
    ordinary = sorted(v for k, vs in values.items() if k.startswith(":") for v in vs)
    return Formats({k: sorted(v) for k, v in values.items() if not k.startswith(":")}, ordinary, **kw)


def spans(text: str, formats: Formats | None) -> list[tuple[int, int, str]]:
    """All spans: the fixed patterns', and tokens of a credential's format that no such span touches."""
    runs = tokens(text)
    base = base_spans(text, runs)
    odd = {r.decode() for r in formats.secrets_of({r for r in runs if len(r) >= 8})} if formats else ()
    if not odd:
        return base
    more = [(m.start(), m.end(), "format") for m in TOKEN.finditer(text) if m[0] in odd and not any(s < m.end() and m.start() < e for s, e, _ in base)]
    return sorted(base + more, key=lambda s: (s[0], KINDS.index(s[2])))


def ahead(texts: list[str | None], formats: Formats, together: int = 500) -> Iterator[str | None]:
    """The texts in order; tokens of some hundred are judged at once before the first of them is given."""
    for at in range(0, len(texts), together):
        part = texts[at : at + together]
        if formats.secret:
            formats.secrets_of({r for t in part if t for r in tokens(t) if len(r) >= 8})
        yield from part


def join_spans(found: list[tuple[int, int, str]]) -> str:
    return ",".join(f"{k}:{s}:{e}" for s, e, k in found)


FOUND = pa.schema([("doc_id", pa.int64()), ("n_assign", pa.int64()), ("n_access", pa.int64()), ("n_hex", pa.int64()), ("base_sha256", pa.string()), ("spans", pa.string())])


def scan(docs: DataFrame, formats: Formats, text: str = "text", key: str = "doc_id") -> DataFrame:
    """Spans of every row, in code points; null text counts as empty. Empty table: empty result. Rows that repeat an id are rows of their own; other columns play no part."""
    shared = docs.sparkSession.sparkContext.broadcast(formats)  # as many states as the bounded sample gives, at most

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = []
            for k, t in zip(b.column(0).to_pylist(), ahead(b.column(1).to_pylist(), shared.value)):
                found = spans(t or "", shared.value)
                base = [s for s in found if s[2] != "format"]
                n = [sum(s[2] == kind for s in base) for kind in KINDS[:3]]
                rows.append((k, *n, hashlib.sha256(join_spans(base).encode()).hexdigest(), join_spans(found)))
            yield batch(FOUND, *(zip(*rows) if rows else [[]] * 6))

    return docs.select(key, text).mapInArrow(run, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")


def redact(docs: DataFrame, formats: Formats, text: str = "text", mark: str = "[SECRET]") -> DataFrame:
    """docs, all columns as given, with every span of their text replaced by a mark; spans that overlap get one. Null text stays null."""
    shared = docs.sparkSession.sparkContext.broadcast(formats)
    names, at = docs.columns, docs.columns.index(text)

    def clean(t: str | None) -> str | None:
        if not t:
            return t
        out, last = [], 0
        for s, e, _ in spans(t, shared.value):
            if e <= last:
                continue
            if s >= last:
                out += [t[last:s], mark]
            last = e
        return "".join([*out, t[last:]]) if out else t

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = pa.array([clean(t) for t in ahead(b.column(at).to_pylist(), shared.value)], b.schema.field(at).type)
            yield pa.RecordBatch.from_arrays([texts if i == at else c for i, c in enumerate(b.columns)], schema=b.schema)

    return docs.mapInArrow(run, docs.schema).select(*names)


def op7_secret_formats(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Formats learned from all documents, and the spans of each."""
    docs = table(spark, sf_dir, "documents")
    return scan(docs, train(docs))
