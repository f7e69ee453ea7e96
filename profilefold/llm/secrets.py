"""Secret scan: fixed patterns, and credential formats learned by grammar inference.

Labelled credentials are samples of public formats, and what the fixed patterns find in documents outside the held-out
fold. For each label a prefix tree of its credentials is folded into a probabilistic automaton: states whose outgoing
frequencies are compatible by a Hoeffding bound are merged. A candidate string is a secret of the format that its
automaton accepts with a likelihood per symbol near the labelled ones'.
"""

from __future__ import annotations

import hashlib
import math
import os
import random
import re
import string
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import fold, stored, table
from .textops import pieces

PIECE = 1_000_000
#: Fixed patterns of the base: kind, pattern, group that is the secret, least length.
BASE = (
    ("assign", re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.A | re.I), 2, 8),
    ("access", re.compile(r"AKIA[A-Z0-9]+"), 0, 16),
    ("hex", re.compile(r"[0-9a-f]{32,}"), 0, 32),
)
_BASE62, _URL64 = string.ascii_letters + string.digits, string.ascii_letters + string.digits + "-_"
#: Public credential formats, as literal text or (alphabet, fewest, most) parts. Labelled samples are drawn from them.
FORMATS: dict[str, tuple] = {
    "code_host": ("ghp_", (_BASE62, 36, 36)),
    "chat_bot": ("xoxb-", (string.digits, 10, 13), "-", (string.digits, 10, 13), "-", (_BASE62, 24, 24)),
    "maps": ("AIza", (_URL64, 35, 35)),
    "payment": ("sk_live_", (_BASE62, 24, 99)),
    "registry": ("npm_", (_BASE62, 36, 36)),
    "web_token": ("eyJhbGciOi", (_BASE62, 10, 60), ".eyJ", (_URL64, 30, 400), ".", (_URL64, 43, 86)),
}
CANDIDATE = re.compile(r"[A-Za-z0-9][A-Za-z0-9_+/=.-]{15,}")
#: Fewest characters of a learned credential.
LEAST = 16
SIGNS = "_+/=.-"
_SIGN = re.compile(r"[_+/=.-]")
_WORDS = ("passw", "secret", "token", "api")
#: Most characters of a literal head: those that all samples of a format begin with.
HEAD = 4
#: Labelled credentials of one kind, and documents looked at for them.
PER_KIND, LABEL_DOCS = 240, 50_000
_ANY = r"(?i:passw|secret|token|api_?key)|AKIA|[0-9a-f]{32}"


def labelled(seed: int = 11, each: int = 240) -> dict[str, list[str]]:
    """Samples of every public format, drawn by rule."""
    rng = random.Random(seed)
    draw = lambda part: part if isinstance(part, str) else "".join(rng.choice(part[0]) for _ in range(rng.randint(*part[1:])))
    return {kind: ["".join(map(draw, parts)) for _ in range(each)] for kind, parts in FORMATS.items()}


def _symbol(c: str, i: int, head: int) -> str:
    if i < head or not c.isascii() or not c.isalnum():
        return c
    return "9" if c.isdigit() else "a" if c.islower() else "A"


def symbols(text: str, head: int) -> list[str]:
    """The first characters stand for themselves, later ones for their class; signs always for themselves."""
    return [_symbol(c, i, head) for i, c in enumerate(text)]


class Automaton:
    """A probabilistic automaton learned from samples by merging compatible prefix-tree states.

    lengths: how often each length was seen counts as well, as one more symbol; a format without a literal head needs it.
    """

    def __init__(self, samples: list[str], confidence: float = 0.05, slack: float = 0.6, lengths: bool = False):
        self.head = min(HEAD, len(os.path.commonprefix(samples)))
        self.lengths = Counter(map(len, samples)) if lengths else None
        self.samples = len(samples)
        self.next: list[dict[str, int]] = [{}]
        self.count: list[dict[str, int]] = [{}]
        self.end: list[int] = [0]
        for s in samples:
            at = 0
            for c in symbols(s, self.head):
                if c not in self.next[at]:
                    self.next[at][c] = len(self.next)
                    self.next.append({})
                    self.count.append({})
                    self.end.append(0)
                self.count[at][c] = self.count[at].get(c, 0) + 1
                at = self.next[at][c]
            self.end[at] += 1
        self.bound = math.sqrt(0.5 * math.log(2 / confidence))
        self._fold()
        rates = [r for r in map(self.rate, samples) if r is not None]
        self.least = min(rates) - slack if rates else math.inf

    def _total(self, q: int) -> int:
        return self.end[q] + sum(self.count[q].values())

    def _differ(self, a: int, n: int, b: int, m: int) -> bool:
        return abs(a / n - b / m) > self.bound * (1 / math.sqrt(n) + 1 / math.sqrt(m))

    def _compatible(self, p: int, q: int) -> bool:
        stack = [(p, q)]
        while stack:
            p, q = stack.pop()
            n, m = self._total(p), self._total(q)
            if not n or not m:
                continue
            if self._differ(self.end[p], n, self.end[q], m):
                return False
            for c in self.next[p].keys() | self.next[q].keys():
                if self._differ(self.count[p].get(c, 0), n, self.count[q].get(c, 0), m):
                    return False
                if c in self.next[p] and c in self.next[q]:
                    stack.append((self.next[p][c], self.next[q][c]))
        return True

    def _join(self, p: int, q: int) -> None:
        """Add the tree below q to state p."""
        stack = [(p, q)]
        while stack:
            p, q = stack.pop()
            self.end[p] += self.end[q]
            for c, n in self.count[q].items():
                self.count[p][c] = self.count[p].get(c, 0) + n
            for c, r in self.next[q].items():
                if c in self.next[p]:
                    stack.append((self.next[p][c], r))
                else:
                    self.next[p][c] = r

    def _fold(self) -> None:
        kept, fringe = [0], [(0, c) for c in sorted(self.next[0])]
        while fringe:
            fringe.sort(key=lambda x: (-self.count[x[0]].get(x[1], 0), x))
            source, c = fringe.pop(0)
            q = self.next[source].get(c)
            if q is None or q in kept:
                continue
            # A state keeps the literal head apart: only states whose symbols are classes may merge.
            into = next((p for p in kept if self._depth_ok(p) and self._depth_ok(q) and self._compatible(p, q)), None)
            if into is None:
                kept.append(q)
                fringe += [(q, x) for x in sorted(self.next[q])]
            else:
                self.next[source][c] = into
                self._join(into, q)
                fringe += [(p, x) for p in kept for x in sorted(self.next[p]) if self.next[p][x] not in kept and (p, x) not in fringe]
        self.states = len(kept)

    def _depth_ok(self, q: int) -> bool:
        if not hasattr(self, "_deep"):
            depth, stack = {0: 0}, [0]
            while stack:
                p = stack.pop()
                for r in self.next[p].values():
                    if r not in depth:
                        depth[r] = depth[p] + 1
                        stack.append(r)
            self._deep = {r for r, d in depth.items() if d >= self.head}
        return q in self._deep

    def walk(self, text: str, start: int, stop: int) -> Iterator[tuple[int, float]]:
        """(end, natural log-likelihood per symbol, the end included) wherever text[start:end] is accepted, end <= stop."""
        at, total = 0, 0.0
        for n in range(stop - start):
            c = _symbol(text[start + n], n, self.head)
            if c not in self.next[at]:
                return
            total += math.log(self.count[at][c] / self._total(at))
            at = self.next[at][c]
            if self.end[at]:
                seen = 0.0 if self.lengths is None else math.log((self.lengths[n + 1] + 0.5) / (self.samples + 1))
                yield start + n + 1, (total + seen + math.log(self.end[at] / self._total(at))) / (n + 2)

    def rate(self, text: str) -> float | None:
        """Log-likelihood per symbol of the whole text; None where the automaton does not accept."""
        return next((r for end, r in self.walk(text, 0, len(text)) if end == len(text)), None)

    def accepts(self, text: str, start: int, stop: int) -> tuple[int, float] | None:
        """The last end, at stop or before a sign, of a string as likely as the labelled samples, and its rate."""
        last = None
        for end, r in self.walk(text, start, stop):
            if (end == stop or text[end] in SIGNS) and end - start >= LEAST and r >= self.least:
                last = end, r
        return last


def labelled_in(docs: DataFrame, per_kind: int = PER_KIND, max_docs: int = LABEL_DOCS) -> dict[str, list[str]]:
    """Credentials that the fixed patterns find in documents outside the held-out fold, by kind: ``like_assign`` and so on.

    Read are about ``max_docs`` documents, chosen by a hash of their id; of each kind the ``per_kind`` values of smallest
    hash are kept. Kinds of fewer than 20 values are left out.
    """
    share = min(1.0, max_docs / max(docs.count(), 1))
    sampled = docs.filter(fold("doc_id") != 1).filter(F.pmod(F.xxhash64("doc_id", F.lit(41)), F.lit(1_000_000)) < int(1e6 * share)).filter(F.col("text").rlike(_ANY)).select("text")

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        least: dict[str, dict[str, int]] = {k: {} for k, *_ in BASE}
        for batch in batches:
            for _, texts in pieces(batch.column("text"), PIECE):
                for text in texts:
                    for kind, a, b in base_spans(text):
                        if b - a >= LEAST:
                            least[kind][text[a:b]] = xxhash.xxh3_64_intdigest(text[a:b]) >> 1
                least = {k: dict(sorted(v.items(), key=lambda x: (x[1], x[0]))[:per_kind]) for k, v in least.items()}
        rows = [(k, value, h) for k, v in least.items() for value, h in v.items()]
        yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.string()), pa.array([r[1] for r in rows], pa.string()), pa.array([r[2] for r in rows], pa.int64())], ["kind", "value", "h"])

    found = stored(sampled.mapInArrow(find, "kind string, value string, h bigint"), "labelled")
    out = {kind: [r["value"] for r in found.filter(F.col("kind") == kind).select("h", "value").distinct().orderBy("h", "value").limit(per_kind).collect()] for kind, *_ in BASE}
    return {f"like_{k}": v for k, v in out.items() if len(v) >= 20}


def learn(samples: dict[str, list[str]] | None = None) -> dict[str, Automaton]:
    """An automaton for each label. Those of a literal head are sure of it; others must match in length and likelihood."""
    out = {}
    for k, v in sorted((samples or labelled()).items()):
        headed = len(os.path.commonprefix(v)) >= HEAD
        out[k] = Automaton(v) if headed else Automaton(v, slack=0.02, lengths=True)
    return out


def base_spans(text: str, whole: bool = False) -> list[tuple[str, int, int]]:
    """(kind, start, end) of the fixed patterns, by start and then kind as listed: of the secret, or of the whole match."""
    found, low = [], None
    for order, (kind, pattern, group, least) in enumerate(BASE):
        if kind == "assign":
            low = text.lower()
            if not any(w in low for w in _WORDS):
                continue
        elif kind == "access" and "AKIA" not in text:
            continue
        given = 0 if whole else group
        found += [(m.start(given), order, m.end(given), kind) for m in pattern.finditer(text) if m.end(group) - m.start(group) >= least]
    return [(kind, a, b) for a, _, b, kind in sorted(found)]


def learned_spans(text: str, automata: dict[str, Automaton], base: list[tuple[str, int, int]]) -> list[tuple[str, int, int]]:
    """Spans that automata add; none overlaps a span of the base or another one.

    A credential starts a run of candidate characters or follows a sign in it, and ends with the run or before a sign:
    it may be glued to a name, a path or a host. The longest one from the first start wins.
    """
    out = []
    for m in CANDIDATE.finditer(text):
        done, b = m.start(), m.start() + len(m[0].rstrip(".=/+"))
        for start in (done, *(x.end() for x in _SIGN.finditer(text, done, b))):
            if start < done:
                continue
            found = [(*x, k) for k, auto in automata.items() if (x := auto.accepts(text, start, b))]
            if found:
                end, _, kind = max(found)
                if not any(x < end and start < y for _, x, y in base):
                    out.append((kind, start, end))
                    done = end
    return out


def _text(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def scan_text(text: str | None, automata: dict[str, Automaton], whole: bool = False) -> tuple[list, list]:
    """(base spans, all spans) of one text; all by start, then base kinds as listed, then learned ones by name."""
    base = base_spans(text or "", whole)
    more = learned_spans(text or "", automata, base)
    rank = {kind: i for i, (kind, *_) in enumerate(BASE)}
    return base, sorted(base + more, key=lambda s: (s[1], rank.get(s[0], len(BASE)), s[0]))


def scan(docs: DataFrame, samples: dict[str, list[str]] | None = None, whole: bool = False) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans, n_spans. Null and empty texts have no spans.

    whole: base spans are those of the patterns' whole matches, keyword included, and not only of the secrets in them.
    """
    automata = docs.sparkSession.sparkContext.broadcast(learn(samples))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for _, texts in pieces(batch.column("text"), PIECE):
                for text in texts:
                    base, spans = scan_text(text, automata.value, whole)
                    kinds = [k for k, _, _ in base]
                    out.append((*(kinds.count(k) for k, *_ in BASE), hashlib.sha256(_text(base).encode()).hexdigest(), _text(spans), len(spans)))
            columns = list(zip(*out)) if out else [[]] * 6
            kinds = [pa.int64()] * 3 + [pa.string()] * 2 + [pa.int64()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array(c, t) for c, t in zip(columns, kinds))], ["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans", "n_spans"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id bigint, n_assign bigint, n_access bigint, n_hex bigint, base_sha256 string, spans string, n_spans bigint")


def redact(docs: DataFrame, samples: dict[str, list[str]] | None = None, mark: str = "[secret]") -> DataFrame:
    """The rows with every span of ``text`` replaced by ``mark`` (overlapping spans by one) and ``n_chars`` made true again.

    Null texts and all other columns stay as they are.
    """
    automata = docs.sparkSession.sparkContext.broadcast(learn(samples))

    def clean(text: str | None) -> str | None:
        spans = scan_text(text, automata.value)[1]
        if not spans:
            return text
        out, at = [], 0
        for _, a, b in spans:
            if a >= at:
                out += [text[at:a], mark]
            at = max(at, b)
        return "".join([*out, text[at:]])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            new = [clean(t) for _, texts in pieces(batch.column("text"), PIECE) for t in texts]
            yield batch.set_column(batch.schema.get_field_index("text"), "text", pa.array(new, pa.string()))

    done = docs.mapInArrow(run, T.StructType(docs.schema.fields))
    if "n_chars" in docs.columns:
        done = done.withColumn("n_chars", F.coalesce(F.length("text").cast(docs.schema["n_chars"].dataType), F.col("n_chars")))
    return done.select(docs.columns)


def op7_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The digest of scan() by whole matches, with labels from the public formats and from the table itself."""
    docs = table(spark, sf_dir, "documents")
    return scan(docs, labelled() | labelled_in(docs), whole=True)
