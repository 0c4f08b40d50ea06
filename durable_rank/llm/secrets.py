"""Secret scans: candidates by pattern, false positives removed by a random forest.

Candidates are values assigned to names that speak of credentials, strings of known credential shapes, and long unbroken strings
with digits. A forest trained from labelled findings decides by the candidate's length, character classes and transitions (against
transitions learnt from words and from random strings), how much of it dictionary words cover, its path and the words near it.
Findings to learn from may be passed as a table; by default they are generated from the forms below with a fixed
seed, since no table here labels secrets. The forest is trained on the driver from at most max_rows findings.

Cases: null and empty texts have no candidates; whole texts of any length are read; repeated rows each give a row; of overlapping
values of assignments and known shapes the longer one is kept, and long strings are what these leave of them; extra columns are ignored or carried along; a missing path counts as the empty path.
"""

from __future__ import annotations

import math
import random
import re
import string
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from durable_rank.llm.common import documents, small_batches, text_strs

#: Words that name credentials, that name harmless digests, and that mark samples.
NAMES = "key token secret password passwd pwd auth credential bearer apikey access private signature".split()
DIGESTS = "commit sha sha1 sha256 md5 digest checksum hash revision uuid guid etag integrity blob image version id".split()
SAMPLES = "example sample test dummy placeholder changeme your fake mock todo xxxx".split()
DICTIONARY = frozenset("about access account action admin after again api app array auth back base before block body build button call case change char check child class clean click client cloud code color column command commit common config connect console const content control core count create current custom data date debug default delete demo dev document done down edit else email enable end entry error event example exit export false feature field file filter find first fix flag font form format from function game get global group handle hash head header help home host http image import index info init inner input insert int invalid item java join json key kind label last layout left length level lib library license line link list load local lock log login main make map mark match max memory menu merge message meta method min mode model module more move name net new next node not null number object off old online open option order org origin other out output package page param parent parse part pass password path pattern person place plain point port post prefix print private process project prop property public push query queue random range raw read ready record ref remote remove render replace report request require reset resource response result return right role root route row rule run safe sample save schema scope screen script search secret section select self send server service session set shell show side simple size sort source space spec split stack start state static status step stop store stream string style success sum super switch sync system table tag task team template temp test text theme this thread time title token tool top total track tree true type under unit update upload url user util valid value var version video view wait warn web when width window with word work world write zero".split())

ASSIGNED = re.compile(r"(?i)\b[\w.\-]{0,40}(?:key|token|secret|passw(?:or)?d|pwd|auth|credential|bearer)[\w.\-]{0,20}[\"']?\s{0,4}(?:=>|:=|=|:)\s{0,4}[\"']?([^\s\"'`,;<>(){}\[\]]{6,})")
KNOWN = re.compile(r"\b(?:AKIA[0-9A-Z]{16}|gh[pousr]_[A-Za-z0-9]{30,}|xox[abprs]-[A-Za-z0-9\-]{10,}|[sr]k_(?:live|test)_[A-Za-z0-9]{16,}|AIza[0-9A-Za-z_\-]{35}|eyJ[A-Za-z0-9_\-]{8,}\.[A-Za-z0-9_\-]{8,}\.[A-Za-z0-9_\-]{8,}|glpat-[A-Za-z0-9_\-]{20})")
LONG = re.compile(r"(?<!\S)\S{20,}")
RUN = re.compile(r"[A-Za-z0-9+/=_\-]{20,}")
DIGIT = re.compile(r"[0-9]")
WORD = re.compile(r"[a-z]+")
NEAR = 48


@dataclass(frozen=True)
class Finding:
    """A candidate with its place, the text around it and its path."""

    value: str
    before: str
    after: str
    path: str
    start: int = 0
    end: int = 0


def candidates(text: str, path: str) -> list[Finding]:
    named = [m.span() for m in KNOWN.finditer(text)]
    taken = list(named)
    if "=" in text or ":" in text:
        for m in ASSIGNED.finditer(text):
            named.append(m.span(1))
            taken.append((m.start(), m.end(1)))
    spans: list[tuple[int, int]] = []
    for a, b in sorted(named):
        if not spans or a >= spans[-1][1]:
            spans.append((a, b))
        elif b - a > spans[-1][1] - spans[-1][0]:
            spans[-1] = (a, b)
    taken.sort()
    at = 0
    for m in LONG.finditer(text):
        if not DIGIT.search(m[0]):
            continue
        for r in RUN.finditer(m[0]):
            a, end = m.start() + r.start(), m.start() + r.end()
            parts = []
            while at < len(taken) and taken[at][0] < end:
                parts.append((a, taken[at][0]))
                a = max(a, taken[at][1])
                if taken[at][1] > end:
                    break  # reaches into the next run
                at += 1
            spans += [(x, y) for x, y in [*parts, (a, end)] if y - x >= 20 and DIGIT.search(text, x, y)]
    return [Finding(text[a:b], text[max(0, a - NEAR) : a], text[b : b + NEAR], path, a, b) for a, b in sorted(spans)]


def covered(value: str) -> float:
    """Share of the characters that dictionary words of at least three letters cover, longest first."""
    low, done, i = value.lower(), 0, 0
    while i < len(low):
        n = next((n for n in range(min(10, len(low) - i), 2, -1) if low[i : i + n] in DICTIONARY), 0)
        done += n
        i += n or 1
    return done / max(1, len(low))


def kinds(value: str) -> str:
    return "".join("d" if c.isdigit() else "u" if c.isupper() else "l" if c.islower() else "s" for c in value)


class Transitions:
    """Smoothed log likelihood of letter pairs, learnt from two sets of strings; compares a string's pairs under both."""

    def __init__(self, likely: list[str], unlikely: list[str]):
        tables = []
        for texts in (likely, unlikely):
            seen = Counter(p for t in texts for p in zip(t.lower(), t.lower()[1:], strict=False))
            total = sum(seen.values())
            tables.append((seen, math.log(total + 2000.0)))
        self.tables = tables

    def gap(self, value: str) -> float:
        pairs = list(zip(value.lower(), value.lower()[1:], strict=False))
        (a, na), (b, nb) = self.tables
        return sum(math.log((a[p] + 1) / (b[p] + 1)) - na + nb for p in pairs) / max(1, len(pairs))


def features(f: Finding, moves: Transitions) -> list[float]:
    v = f.value
    k = kinds(v)
    n = max(1, len(v))
    turns = sum(a != b for a, b in zip(k, k[1:], strict=False)) / max(1, n - 1)
    counts = Counter(v)
    entropy = -sum(c / n * math.log2(c / n) for c in counts.values())
    before, after, path = WORD.findall(f.before.lower()), WORD.findall(f.after.lower()), f.path.lower()
    low = v.lower()
    hexed = all(c in "0123456789abcdef-" for c in low)
    return [
        len(v), len(v) in (32, 40, 64), entropy, len(counts) / n, k.count("d") / n, k.count("u") / n, k.count("l") / n, k.count("s") / n, turns,
        moves.gap(v), covered(v), hexed, low.count("-"), low.count("/"), low.count("_"), low.count("."), bool(KNOWN.match(v)), any(s in low for s in SAMPLES),
        any(any(x in w for x in NAMES) for w in before[-3:]), any(w in DIGESTS for w in before[-3:]), any(any(x in w for x in SAMPLES) for w in before + after),
        "=" in f.before[-6:], ":" in f.before[-4:], f.before[-1:] in "\"'" and f.before != "", "http" in f.before[-16:].lower() or "://" in v, "@" in v or f.after[:1] == "@",
        any(x in path for x in ("test", "example", "doc", "sample", "fixture")), any(x in path for x in ("lock", "sum", "min.js", ".svg", ".map")), any(x in path for x in ("env", "conf", "cred", "secret", ".pem")),
    ]


def generated_findings(n: int = 4000, seed: int = 17) -> list[tuple[Finding, int]]:
    """Labelled findings of common forms, half of them secrets."""
    rng = random.Random(seed)
    draw = lambda letters, k: "".join(rng.choice(letters) for _ in range(k))
    hexes, base, alnum = "0123456789abcdef", string.ascii_letters + string.digits + "+/", string.ascii_letters + string.digits
    words = sorted(DICTIONARY)
    filler = ["".join(rng.choice(["th", "er", "on", "an", "re", "he", "in", "ed", "nd", "ha"]) for _ in range(rng.randint(1, 4))) for _ in range(200)]
    paths = ["src/app.py", "config/.env", "deploy/settings.yaml", "src0", "src7", "README.md", "tests/test_api.py", "package-lock.json", "docs/guide.md", "lib/util.js", ""]
    say = lambda k: " ".join(rng.choice(filler) for _ in range(k))

    def secret() -> tuple[str, str, str]:
        form, quote = rng.randrange(7), rng.choice(['"', "'", ""])
        value = [draw(hexes, rng.choice((32, 40, 40, 64))), "AKIA" + draw(string.ascii_uppercase + rng.choice((string.digits, "")), 16), "ghp_" + draw(alnum, 36), "sk_live_" + draw(alnum, 24), draw(base, rng.randint(24, 64)), draw(alnum + "!@#$%^&*", rng.randint(10, 20)), "eyJ" + draw(alnum, 20) + "." + draw(alnum, 40) + "." + draw(alnum, 30)][form]
        name = rng.choice(["token", "api_key", "secret", "password", "AUTH_TOKEN", "access_key", "client_secret", "apikey"])
        if KNOWN.match(value) and rng.random() < 0.4:  # a known shape says enough by itself
            return value, f"{say(3)} {rng.choice(('', '(', quote))}", f"{quote} {say(3)}"
        return value, f"{say(3)} {name}{rng.choice((' = ', '=', ': ', ' := '))}{quote}", f"{quote} {say(3)}"

    def harmless() -> tuple[str, str, str]:
        form = rng.randrange(11)
        if form == 0:
            return draw(hexes, 40), f"{say(2)} commit ", f" {say(2)}"
        if form == 1:
            return draw(hexes, 64), f"{say(2)} sha256:", f" {say(2)}"
        if form == 2:
            return "-".join(draw(hexes, k) for k in (8, 4, 4, 4, 12)), f"{say(2)} {rng.choice(('id', 'uuid'))}={rng.choice(('', chr(34)))}", f" {say(2)}"
        if form == 3:
            return rng.choice(["YOUR_API_KEY_HERE", "changeme", "xxxxxxxxxxxxxxxxxxxx", "<insert-token>", "example-token-1234567890", "dummy_password_123"]), f"{say(2)} {rng.choice(('token', 'api_key', 'password'))} = {rng.choice(('', chr(34)))}", f" {say(1)}"
        if form == 4:
            return "".join(rng.choice(words).title() for _ in range(rng.randint(3, 6))) + rng.choice(("2", "V1", "64")), f"{say(3)} ", f"( {say(2)}"
        if form == 5:
            return "/".join(rng.choice(words) for _ in range(rng.randint(3, 7))) + f"/{rng.randint(1, 99)}", f"{say(2)} https:", f" {say(2)}"
        if form == 6:
            return "_".join(rng.choice(words) for _ in range(rng.randint(3, 5))), f"{say(1)} {rng.choice(('key', 'token', 'auth', 'secret'))}={rng.choice(('', chr(34)))}", f" {say(1)}"
        if form == 7:
            return draw(string.digits, rng.randint(20, 30)), f"{say(4)} ", f" {say(3)}"
        if form == 8:
            return f"{rng.choice(words)}.{rng.choice(words)}.{rng.choice(words)}()", f"{say(1)} {rng.choice(('token', 'password', 'key'))} = ", f" {say(1)}"
        if form == 9:
            return draw(base, 60), f"{say(1)} integrity sha512-", f" {say(1)}"
        return "".join(rng.choice(filler) for _ in range(5)) + str(rng.randint(0, 9)), f"{say(4)} ", f" {say(3)}"

    made = []
    for i in range(n):
        value, before, after = harmless() if i % 2 else secret()
        made.append((Finding(value, before[-NEAR:], after[:NEAR], rng.choice(paths)), 1 - i % 2))
    return made


class Forest:
    """Random forest of gini trees on bootstrapped rows, each split choosing among a random share of the features."""

    def __init__(self, x: np.ndarray, y: np.ndarray, trees: int = 40, depth: int = 9, leaf: int = 3, seed: int = 5):
        rng = np.random.default_rng(seed)
        self.trees = []
        for _ in range(trees):
            rows = rng.integers(0, len(x), len(x))
            self.trees.append(self._grow(x[rows], y[rows], depth, leaf, rng))

    def _grow(self, x, y, depth, leaf, rng) -> list[tuple[int, float, int, int, float]]:
        """Nodes as (feature, threshold, left, right, share); feature -1 at a leaf."""
        nodes: list = []

        def node(rows: np.ndarray, depth: int) -> int:
            at, share = len(nodes), float(y[rows].mean())
            nodes.append((-1, 0.0, 0, 0, share))
            if depth == 0 or share in (0.0, 1.0) or len(rows) < 2 * leaf:
                return at
            best = (2 * share * (1 - share) * len(rows) - 1e-9, -1, 0.0)
            for f in rng.choice(x.shape[1], max(1, round(math.sqrt(x.shape[1]))), replace=False):
                v = x[rows, f]
                for t in np.unique(np.quantile(v, np.linspace(0.05, 0.95, 12))):
                    left = v <= t
                    n = int(left.sum())
                    if leaf <= n <= len(rows) - leaf:
                        p, q = y[rows[left]].mean(), y[rows[~left]].mean()
                        cost = 2 * p * (1 - p) * n + 2 * q * (1 - q) * (len(rows) - n)
                        if cost < best[0]:
                            best = (cost, int(f), float(t))
            if best[1] >= 0:
                left = x[rows, best[1]] <= best[2]
                nodes[at] = (best[1], best[2], node(rows[left], depth - 1), node(rows[~left], depth - 1), share)
            return at

        node(np.arange(len(x)), depth)
        return nodes

    def predict(self, x: np.ndarray) -> np.ndarray:
        """Mean share of secrets in the leaves that each row reaches."""
        total = np.zeros(len(x))
        for tree in self.trees:
            feature, threshold, left, right, share = (np.array(c) for c in zip(*tree, strict=True))
            at = np.zeros(len(x), int)
            while (inner := feature[at] >= 0).any():
                go = at[inner]
                at[inner] = np.where(x[inner, feature[go]] <= threshold[go], left[go], right[go])
            total += share[at]
        return total / len(self.trees)


@dataclass
class Model:
    moves: Transitions
    forest: Forest

    def scores(self, found: list[Finding]) -> np.ndarray:
        return self.forest.predict(np.array([features(f, self.moves) for f in found], float)) if found else np.zeros(0)


def train(findings: list[tuple[Finding, int]]) -> Model:
    moves = Transitions(sorted(DICTIONARY), [f.value for f, y in findings if y])
    x = np.array([features(f, moves) for f, _ in findings], float)
    return Model(moves, Forest(x, np.array([y for _, y in findings], float)))


def labelled(table: DataFrame, max_rows: int = 20_000) -> list[tuple[Finding, int]]:
    """At most max_rows labelled findings of a table (value, before, after, path, secret), those with the smallest hashes."""
    rows = table.where("value is not null and secret is not null").orderBy(F.xxhash64("value", "before", "after", "path"), "value").limit(max_rows).collect()
    return [(Finding(r.value, r.before or "", r.after or "", r.path or ""), int(r.secret > 0)) for r in rows]


def scan(docs: DataFrame, model: Model | None = None, path_col: str = "source", threshold: float = 0.5, redact: str | None = None) -> DataFrame:
    """Without redact: doc_id, n_candidates, n_secrets, top_score and spans (start-end pairs as text). With it: docs, each secret replaced."""
    shared = docs.sparkSession.sparkContext.broadcast(model or train(generated_findings()))
    path = F.coalesce(F.col(path_col).cast("string"), F.lit("")) if path_col in docs.columns else F.lit("")
    source = docs.withColumn("__path", path) if redact is not None else docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), path.alias("__path"))
    kept = [c for c in source.columns if c != "__path"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        for batch in small_batches(batches):
            texts = batch.column("text").to_pylist()
            found = [candidates(t or "", p) for t, p in zip(texts, text_strs(batch, "__path"), strict=True)]
            flat = [f for own in found for f in own]
            score, at = model.scores(flat), 0
            rows = []
            for t, own in zip(texts, found, strict=True):
                s = score[at : at + len(own)]
                at += len(own)
                rows.append((t, len(own), [f for f, p in zip(own, s, strict=True) if p >= threshold], float(s.max(initial=0.0))))
            if redact is not None:
                made = [replaced(t, hits, redact) for t, _, hits, _ in rows]
                columns = {c: batch.column(c) for c in kept} | {"text": pa.array(made, pa.string())}
                if "n_chars" in columns:
                    old = columns["n_chars"]
                    columns["n_chars"] = pa.array([n if a is b else len(b) for n, a, b in zip(old.to_pylist(), texts, made, strict=True)], old.type)
                yield pa.RecordBatch.from_arrays(list(columns.values()), list(columns))
            else:
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array([r[1] for r in rows], pa.int64()), pa.array([len(r[2]) for r in rows], pa.int64()), pa.array([r[3] for r in rows], pa.float64()), pa.array([",".join(f"{f.start}-{f.end}" for f in r[2]) for r in rows])], ["doc_id", "n_candidates", "n_secrets", "top_score", "spans"])

    return source.mapInArrow(run, docs.schema if redact is not None else "doc_id long, n_candidates long, n_secrets long, top_score double, spans string")


def replaced(text: str | None, hits: list[Finding], mark: str) -> str | None:
    if not hits:
        return text
    parts, at = [], 0
    for f in hits:
        parts += [text[at : f.start], mark]
        at = f.end
    return "".join([*parts, text[at:]])


def op5_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(documents(spark, sf_dir))
