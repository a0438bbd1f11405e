"""Secret scans: pattern rules, and a character convolutional network over wider candidates.

The rules find assignments, access keys and long hex strings. The network looks at every
candidate with the text around it, a long one in overlapping windows, and adds those it takes for
secrets. A candidate is a run of 8 or more key characters with a digit, or any such run behind
``=`` or ``:``; addresses, numbers, dates, mail names and paths are candidates too, and it is
the network that turns them down.

It is trained here, in numpy, on labelled findings. Of the corpus, findings of the rules are
positives and all other candidates negatives. So that the network does not just learn the rules,
each positive also comes in forms that no rule knows: its characters replaced at random, inside
its own context and inside the context of a negative. Made-up findings of common shapes (keyed
and bare, plain words, numbers, addresses, file names) stand by so that both labels always exist.
Scores are calibrated by Platt's method on held-out findings, and the threshold is the highest
that keeps the recall asked for there.

Defined cases: a null or empty text has no span; spans are code points, end exclusive; equal
rows get equal values; an empty table gives no row; long texts are scanned whole; a column
``spans`` of the input gives way to the spans, and ``scrub`` leaves it as it is.
"""

from __future__ import annotations

import random
import re
import string

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import chunks, tidy

#: The base patterns of the contract, and their least lengths.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]{12,}")  # 16 characters with its head
HEX = re.compile(r"[0-9a-f]{32,}")
KINDS = ("assign", "access", "hex", "network")
ASSIGN_LEAST = 8

CANDIDATE = re.compile(r"(?<![A-Za-z0-9+/_=.@-])(?=[A-Za-z+/_=.@-]*[0-9])[A-Za-z0-9+/_=.@-]{8,}")
VALUE = re.compile(r"""[=:][\x20"']{0,2}([A-Za-z0-9+/_.@!$%^&*-]{8,})""")
PART = re.compile(r"(?=[A-Za-z+_-]*[0-9])[A-Za-z0-9+_-]{8,}")
#: Bounds: findings drawn for training from the corpus, and characters of one view.
TRAIN_ROWS, KEPT_CHARS, AROUND = 1500, 64, 32
RECALL, LEAST_SCORE = 0.95, 0.9
#: Windows that are scored at once (each takes 140 kB in the convolution), and that wait to be.
SCORED, ASKED = 32, 256
_HINT = "(?i)passw|secret|token|api_?key"


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind, end) of the rules' matches, by start, then kind."""
    out = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m.group(2)) >= ASSIGN_LEAST]
    out += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text)]
    out += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return sorted(out)


def candidates(text: str) -> list[tuple[int, int]]:
    """Spans of the candidates; a run that both patterns give, or one inside another, is one."""
    out: list[tuple[int, int]] = []
    for a, b in sorted([m.span() for m in CANDIDATE.finditer(text)] + [m.span(1) for m in VALUE.finditer(text)], key=lambda s: (s[0], -s[1])):
        if not out or b > out[-1][1]:
            out.append((a, b))
    return out


def views(start: int, end: int, text: str) -> list[tuple[int, int]]:
    """What the network is shown of a candidate: all of it, or if it is long, overlapping windows
    over all of it and its parts between / and = that are candidates themselves."""
    if end - start <= KEPT_CHARS:
        return [(start, end)]
    out = {(a, a + KEPT_CHARS) for a in [*range(start, end - KEPT_CHARS, KEPT_CHARS // 2), end - KEPT_CHARS]}
    for m in PART.finditer(text, start, end):
        if m.end() - m.start() <= KEPT_CHARS:
            out.add(m.span())
    return sorted(out)


def joined(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Spans with overlapping ones made one."""
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a < out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def window(text: str, start: int, end: int) -> str:
    """The candidate's characters (KEPT_CHARS at most, see views) with what stands before and behind it, at fixed places."""
    before = text[max(0, start - AROUND) : start].rjust(AROUND, "\0")
    body = text[start : min(end, start + KEPT_CHARS)].ljust(KEPT_CHARS, "\0")
    return before + body + text[end : end + AROUND].ljust(AROUND, "\0")


def _classes(c: str) -> int:
    for i, group in enumerate(("\0", string.digits, "abcdef", "ghijklmnopqrstuvwxyz", "ABCDEF", "GHIJKLMNOPQRSTUVWXYZ", "=:", "\"'`", " \t\n", "+/", "-_", ".,;!?")):
        if c in group:
            return i
    return 12


_CLASS = np.array([_classes(chr(i)) for i in range(128)] + [13], np.int64)
N_CLASSES, N_LETTERS = 14, 26


def encode(windows: list[str]) -> np.ndarray:
    """One-hot planes: the class of each character, its letter whatever the case, and whether it
    is inside the candidate's place."""
    n, width = len(windows), 2 * AROUND + KEPT_CHARS
    points = np.frombuffer("".join(windows).encode("utf-32-le", "surrogatepass"), np.uint32).reshape(n, width)
    small = np.minimum(points, 128)
    out = np.zeros((n, width, N_CLASSES + N_LETTERS + 1), np.float32)
    np.put_along_axis(out, _CLASS[small][:, :, None], 1, axis=2)
    low = np.where((small >= 65) & (small <= 90), small + 32, small).astype(np.int64) - 97
    i, j = np.nonzero((low >= 0) & (low < N_LETTERS))
    out[i, j, N_CLASSES + low[i, j]] = 1
    out[:, AROUND : AROUND + KEPT_CHARS, -1] = 1
    return out


class Network:
    """Convolution over characters, ReLU, maximum by thirds (before, inside, behind), a dense
    layer; logistic loss and Adam. Weights are float32 and training is seeded."""

    WIDTH, FILTERS, HIDDEN = 7, 24, 24

    def __init__(self, seed: int = 11):
        rng = np.random.default_rng(seed)
        depth = N_CLASSES + N_LETTERS + 1
        self.w = {
            "conv": rng.normal(0, (self.WIDTH * depth / 4) ** -0.5, (self.WIDTH * depth, self.FILTERS)),
            "cb": np.zeros(self.FILTERS),
            "dense": rng.normal(0, (3 * self.FILTERS) ** -0.5, (3 * self.FILTERS, self.HIDDEN)),
            "db": np.zeros(self.HIDDEN),
            "out": rng.normal(0, self.HIDDEN**-0.5, (self.HIDDEN, 1)),
            "ob": np.zeros(1),
        }
        self.w = {k: v.astype(np.float32) for k, v in self.w.items()}
        self.slope, self.shift, self.threshold = 1.0, 0.0, 0.5
        self.rng = rng

    def _patches(self, x: np.ndarray) -> np.ndarray:
        view = np.lib.stride_tricks.sliding_window_view(x, self.WIDTH, axis=1)
        return np.ascontiguousarray(view.transpose(0, 1, 3, 2)).reshape(len(x), view.shape[1], -1)

    def _forward(self, x: np.ndarray) -> tuple:
        p = self._patches(x)
        a = np.maximum(p @ self.w["conv"] + self.w["cb"], 0)
        cut = [0, AROUND, AROUND + KEPT_CHARS - self.WIDTH + 1, a.shape[1]]
        where = [a[:, i:j].argmax(1) + i for i, j in zip(cut[:-1], cut[1:], strict=True)]
        top = np.concatenate([np.take_along_axis(a, k[:, None, :], 1)[:, 0] for k in where], 1)
        h = np.maximum(top @ self.w["dense"] + self.w["db"], 0)
        return p, a, where, top, h, (h @ self.w["out"] + self.w["ob"])[:, 0]

    def raw(self, x: np.ndarray) -> np.ndarray:
        return np.concatenate([self._forward(x[k : k + SCORED])[-1] for k in range(0, len(x), SCORED)]) if len(x) else np.zeros(0)

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-(self.slope * self.raw(x) + self.shift)))

    def fit(self, x: np.ndarray, y: np.ndarray, epochs: int = 6, rate: float = 3e-3) -> None:
        m = {k: np.zeros_like(v) for k, v in self.w.items()}
        s = {k: np.zeros_like(v) for k, v in self.w.items()}
        step = 0
        for _ in range(epochs):
            order = self.rng.permutation(len(x))
            for k in range(0, len(x), 64):
                step += 1
                at = order[k : k + 64]
                for name, g in self._gradient(x[at], y[at]).items():
                    m[name] = 0.9 * m[name] + 0.1 * g
                    s[name] = 0.99 * s[name] + 0.01 * g * g
                    self.w[name] = (self.w[name] - rate * (m[name] / (1 - 0.9**step)) / (np.sqrt(s[name] / (1 - 0.99**step)) + 1e-7)).astype(np.float32)

    def _gradient(self, x: np.ndarray, y: np.ndarray) -> dict[str, np.ndarray]:
        p, a, where, top, h, z = self._forward(x)
        dz = ((1 / (1 + np.exp(-z)) - y) / len(x))[:, None].astype(np.float32)
        dh = dz @ self.w["out"].T * (h > 0)
        dtop = dh @ self.w["dense"].T
        dconv, dcb = np.zeros_like(self.w["conv"]), np.zeros_like(self.w["cb"])
        rows = np.arange(len(x))[:, None]
        for t, k in enumerate(where):
            g = dtop[:, t * self.FILTERS : (t + 1) * self.FILTERS] * (np.take_along_axis(a, k[:, None, :], 1)[:, 0] > 0)
            dconv += np.einsum("nfd,nf->df", p[rows, k], g, optimize=True)
            dcb += g.sum(0)
        return {"conv": dconv, "cb": dcb, "dense": top.T @ dh, "db": dh.sum(0), "out": h.T @ dz, "ob": dz.sum(0)}

    def calibrate(self, x: np.ndarray, y: np.ndarray, recall: float = RECALL) -> None:
        """Platt's slope and shift by Newton steps, then the highest threshold with the recall."""
        z = self.raw(x).astype(float)
        n1, n0 = float(y.sum()), float((1 - y).sum())
        goal = np.where(y > 0, (n1 + 1) / (n1 + 2), 1 / (n0 + 2))
        ab = np.array([1.0, 0.0])
        for _ in range(30):
            q = 1 / (1 + np.exp(-np.clip(ab[0] * z + ab[1], -30, 30)))
            w = q * (1 - q) + 1e-6
            grad = np.array([((q - goal) * z).sum(), (q - goal).sum()]) + 1e-3 * (ab - [1.0, 0.0])
            hess = np.array([[(w * z * z).sum() + 1e-3, (w * z).sum()], [(w * z).sum(), w.sum() + 1e-3]])
            move = np.linalg.solve(hess, grad)
            ab = ab - move
            if abs(move).max() < 1e-6:
                break
        self.slope, self.shift = float(ab[0]), float(ab[1])
        hits = np.sort(self.score(x)[y > 0])
        at = min(len(hits) - 1, int(np.floor((1 - recall) * len(hits)))) if len(hits) else 0
        self.threshold = float(min(hits[at], LEAST_SCORE)) if len(hits) else LEAST_SCORE


def made_up(rows: int, seed: int = 5) -> list[tuple[str, int]]:
    """Labelled windows of common shapes."""
    rng = random.Random(seed)
    words = ["".join(rng.choice("etaoinshrdlu") for _ in range(rng.randint(2, 9))) for _ in range(200)]
    text = lambda n: " ".join(rng.choice(words) for _ in range(n))
    of = lambda alphabet, a, b: "".join(rng.choice(alphabet) for _ in range(rng.randint(a, b)))
    secret = [
        lambda: "AKIA" + of(string.ascii_uppercase + string.digits, 16, 20),
        lambda: of("0123456789abcdef", 24, 64),
        lambda: of("0123456789ABCDEF", 24, 64),
        lambda: of(string.ascii_letters + string.digits + "+/", 24, 60) + rng.choice(["", "=", "=="]),
        lambda: rng.choice(["ghp_", "sk-", "xoxb-", "key-"]) + of(string.ascii_letters + string.digits, 24, 40),
    ]
    plain = [
        lambda: "-".join(rng.choice(words) for _ in range(5)) + f"-{rng.randint(1, 99)}",
        lambda: "/".join(rng.choice(words) for _ in range(5)) + f"/{rng.randint(1, 9999)}",
        lambda: "_".join(rng.choice(words) for _ in range(5)) + f"_{rng.randint(1, 99)}",
        lambda: "".join(rng.choice(words).capitalize() for _ in range(5)) + str(rng.randint(1, 99)),
        lambda: of(string.digits, 20, 26),
        lambda: "-" * rng.randint(8, 20) + str(rng.randint(1, 2030)) + "=" * rng.randint(8, 20),
        lambda: f"{rng.randint(1990, 2030)}-{rng.randint(1, 12):02d}-{rng.randint(1, 28):02d}T{rng.randint(0, 23):02d}-{rng.randint(0, 59):02d}-00Z",
    ]
    path = lambda: "/" + "/".join(rng.choice(words) for _ in range(rng.randint(10, 30))) + f"/{rng.randint(1, 9999)}/"
    out = []
    for _ in range(rows // 2):
        for label, makers in ((1, secret), (0, plain)):
            body = rng.choice(makers)()
            head = f"{text(6)}{rng.choice([' ', ' key = ', ': ', ' (', ' \"', '='] if label else [' ', ' see ', ' (', ': ', ' /'])}"
            whole = f"{head}{body}{rng.choice(['', '.', ' ', '\"', ')'])} {text(5)}"
            body_at = len(head)
            if rng.random() < 0.2:  # inside a long run: a window that holds most of the body, or one of a harmless run
                lead = path()
                whole = head + lead + (body if label else path()) + whole[body_at + len(body) :]
                a, end = body_at + len(lead), body_at + len(lead) + len(body)
                seen = [v for c in candidates(whole) for v in views(*c, whole)] or [(a, end)]
                best = max(seen, key=lambda v: min(v[1], end) - max(v[0], a)) if label else rng.choice(seen)
                out.append((window(whole, *best), label))
                continue
            out.append((window(whole, body_at, body_at + min(len(body), KEPT_CHARS)), label))
    return out


def made_up_short(rows: int, seed: int = 6) -> list[tuple[str, int]]:
    """Labelled windows of short findings: keyed passwords against numbers, addresses and names."""
    rng = random.Random(seed)
    of = lambda alphabet, a, b: "".join(rng.choice(alphabet) for _ in range(rng.randint(a, b)))
    word = lambda: of("etaoinshrdlu", 3, 9)
    text = lambda n: " ".join(word() for _ in range(n))
    mixed = string.ascii_letters + string.digits
    plain = [
        lambda: ".".join(str(rng.randint(1, 255)) for _ in range(4)),
        lambda: f"{word()}.{rng.randint(1, 99)}@{word()}{rng.randint(1, 9)}.{rng.choice(['com', 'org', 'example.com'])}",
        lambda: f"{rng.randint(100, 999)}-{rng.randint(1000, 9999)}",
        lambda: of(string.digits, 8, 19),
        lambda: f"{rng.randint(1950, 2035)}-{rng.randint(1, 12):02d}-{rng.randint(1, 28):02d}",
        lambda: f"{word()}_{rng.randint(1, 9999)}.{rng.choice(['jpg', 'pdf', 'txt', 'csv'])}",
        lambda: f"v{rng.randint(1, 9)}.{rng.randint(0, 20)}.{rng.randint(0, 20)}-{rng.choice(['beta', 'rc', word()])}",
        lambda: f"{word()}{word()}{rng.randint(1, 99)}",
        lambda: f"{word().capitalize()}-{rng.randint(1, 2000)}-{word()}",
        lambda: f"{word()}{word()}",
    ]
    out = []
    for _ in range(rows // 2):
        for label in (1, 0):
            body = of(mixed, 9, 19) if label else rng.choice(plain)()
            key = rng.choice(["pwd", "pass", "auth", "key", "credential", "passphrase", "pin"]) + rng.choice(["=", ": ", " = ", ':"', "='"])
            head = f"{text(6)} {key if label else rng.choice(['', '', '(', 'see ', 'id=', 'page: ', 'from ', 'at: ', 'no. '])}"
            whole = f"{head}{body}{rng.choice(['', '.', ' ', ',', ')'])} {text(5)}"
            out.append((window(whole, len(head), len(head) + len(body)), label))
    return out


def turned(findings: list[tuple[str, int]], rows: int, seed: int = 9) -> list[tuple[str, int]]:
    """Positives in forms that no rule knows: letters and digits replaced at random by letters of
    both cases and digits, in their own context or in that of a negative. 1 throughout."""
    rng = random.Random(seed)
    good, bad = ([w for w, y in findings if y == label] for label in (1, 0))
    out = []
    for k in range(rows if good else 0):
        w, other = rng.choice(good), rng.choice(bad or good)
        body = "".join(rng.choice(string.ascii_letters + string.digits) if c.isalnum() else c for c in w[AROUND:-AROUND])
        home = w if k % 2 or not bad else other
        out.append((home[:AROUND] + body + home[-AROUND:], 1))
    return out


def train(findings: list[tuple[str, int]], seed: int = 11) -> Network:
    """A calibrated network from labelled windows, of which a fifth only serves calibration."""
    both = made_up(TRAIN_ROWS) + made_up_short(TRAIN_ROWS // 2) + findings + turned(findings, TRAIN_ROWS // 3)
    order = np.random.default_rng(seed).permutation(len(both))
    x, y = encode([both[i][0] for i in order]), np.array([both[i][1] for i in order], np.float32)
    own = len(both) // 5
    net = Network(seed)
    net.fit(x[own:], y[own:])
    net.calibrate(x[:own], y[:own])
    return net


def _scan(texts: pa.Array) -> tuple[list[str], np.ndarray, np.ndarray]:
    """(texts, whether a rule may match, whether a candidate may): by RE2 on the raw bytes."""
    texts = texts.fill_null("") if texts.null_count else texts
    rule = pc.or_(pc.match_substring_regex(texts, _HINT), pc.match_substring_regex(texts, "AKIA[A-Z0-9]{12}|[0-9a-f]{32}"))
    wide = pc.match_substring_regex(texts, "[0-9=:]")
    return texts, rule.to_numpy(zero_copy_only=False), wide.to_numpy(zero_copy_only=False)


def labelled_findings(docs: DataFrame, text: str, rows: int = TRAIN_ROWS) -> list[tuple[str, int]]:
    """At most so many labelled windows of the corpus, half of each label, those with the least
    hashes: 1 where a rule found the candidate, else 0."""

    def run(batches):
        for batch in batches:
            for part in chunks(batch, text):
                texts, _, wide = _scan(part.column(0))
                got: dict[str, int] = {}
                for i in np.flatnonzero(wide):
                    t = texts[int(i)].as_py()
                    found = base_spans(t)
                    for a, b in (v for c in candidates(t) for v in views(*c, t)):
                        got[window(t, a, b)] = int(any(s < b and a < e for s, _, e in found))
                yield pa.RecordBatch.from_arrays([pa.array(list(got), pa.string()), pa.array(list(got.values()), pa.int32())], names=["w", "y"])

    got = docs.select(text).mapInArrow(tidy(run), "w string, y int").withColumn("h", F.xxhash64("w"))
    few = Window.partitionBy("y").orderBy("h", "w")
    least = got.groupBy("w").agg(F.min("y").alias("y"), F.min("h").alias("h")).withColumn("k", F.row_number().over(few)).where(F.col("k") <= rows // 2)
    return [(r["w"], r["y"]) for r in least.orderBy("y", "h", "w").collect()]


SCHEMA = "spans array<struct<start:long,kind:string,end:long>>"


def find_secrets(docs: DataFrame, net: Network, text: str = "text") -> DataFrame:
    """docs with spans: the rules' and the network's, by start, then kind as listed in KINDS."""
    docs = docs.drop("spans")
    held = docs.sparkSession.sparkContext.broadcast(net)
    k = docs.columns.index(text)

    def run(batches):
        for batch in batches:
            for part in chunks(batch, text):
                value = [[{"start": a, "kind": KINDS[c], "end": b} for a, c, b in s] for s in scan(part.column(k), held.value)]
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(value, pa.list_(pa.struct([("start", pa.int64()), ("kind", pa.string()), ("end", pa.int64())])))], names=[*part.schema.names, "spans"])

    return docs.mapInArrow(tidy(run), ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema), SCHEMA]))


def scan(values: pa.Array, model: Network) -> list[list[tuple[int, int, int]]]:
    """(start, kind, end) of each text's spans."""
    texts, rule, wide = _scan(values)
    spans: list[list[tuple[int, int, int]]] = [[] for _ in range(len(texts))]
    told: dict[int, list[tuple[int, int]]] = {}
    ask: list[tuple[int, int, int, str]] = []

    def answer() -> None:
        for (i, a, b, _), s in zip(ask, model.score(encode([w for *_, w in ask])), strict=True):
            if s >= model.threshold:
                told.setdefault(i, []).append((a, b))
        ask.clear()

    for i in np.flatnonzero(rule | wide).tolist():
        t = texts[i].as_py()
        if rule[i]:
            spans[i] = base_spans(t)
        if wide[i]:
            for a, b in (v for c in candidates(t) for v in views(*c, t)):
                ask.append((i, a, b, window(t, a, b)))
                if len(ask) == ASKED:
                    answer()
    if ask:
        answer()
    for i, own in told.items():
        spans[i] += [(a, 3, b) for a, b in joined(own)]
    return [sorted(s) for s in spans]


def redact(text: str, spans: list[tuple[int, int]], mark: str = "[SECRET]") -> str:
    """text with each stretch that spans cover replaced by the mark."""
    out, at = [], 0
    for a, b in spans:
        if a >= at:
            out += [text[at:a], mark]
        at = max(at, b)
    return "".join([*out, text[at:]])


def scrub(docs: DataFrame, net: Network, text: str = "text") -> DataFrame:
    """docs with every found span replaced by a mark; other texts, and null ones, as they are."""
    held = docs.sparkSession.sparkContext.broadcast(net)
    k = docs.columns.index(text)

    def run(batches):
        for batch in batches:
            for part in chunks(batch, text, 1 << 20):
                spans = scan(part.column(k), held.value)
                if any(spans):
                    values = part.column(k).to_pylist()
                    for i, own in enumerate(spans):
                        if own:
                            values[i] = redact(values[i], [(a, b) for a, _, b in own])
                    part = part.set_column(k, part.schema.field(k), pa.array(values, part.schema.field(k).type))
                yield part

    return docs.mapInArrow(tidy(run), docs.schema)
