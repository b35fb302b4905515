"""Personal data: generous candidates, boosted trees, calibrated thresholds.

Base kinds (email, ip, card, phone) follow fixed patterns and checks and always
stay. Further generators propose overlapping spans with high recall (keys and
tokens, local phone numbers, account and social numbers, written-out addresses);
gradient-boosted trees score each from its format and its context, and each kind's
threshold is calibrated on held-out examples. The model is trained on the driver on
``TRAIN_ROWS`` examples made from templates with a fixed seed, so it never depends
on the corpus.

Defined cases: a null or empty text has no spans; overlapping accepted candidates
keep the better score (ties: the earlier, then the longer); repeated rows give equal
results; very long digit or letter runs are scanned in linear time; an empty table
gives an empty result.
"""

from __future__ import annotations

import hashlib
import math
import random
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._common import free_name

BASE = ("email", "ip", "card", "phone")
MORE = ("secret", "phone_local", "national_id", "account", "email_spelled")
KINDS = BASE + MORE
TRAIN_ROWS = 6000
PRECISION = 0.98

_LOCAL_END = re.compile(r"[A-Za-z0-9._%+-]+\Z")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
# possessive runs, begun only where a run of digits begins: the same matches without rescanning long runs
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_MAIL_CHARS = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")

_WIDE = {
    "secret": re.compile(r"(?<![A-Za-z0-9_/+-])(?=[A-Za-z_/+-]*[0-9])[A-Za-z0-9_/+-]{16,}+"),
    "phone_local": re.compile(r"(?<![0-9])\(?[0-9]{3}\)?[ .-]{1,2}[0-9]{3}[ .-][0-9]{4}(?![0-9])"),
    "national_id": re.compile(r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])"),
    "account": re.compile(r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])"),
    "email_spelled": re.compile(r"(?<![A-Za-z0-9._-])[A-Za-z0-9._-]{1,64} ?(?:\(at\)|\[at\]|\bat\b) ?[A-Za-z0-9-]{1,63} ?(?:\(dot\)|\[dot\]|\bdot\b) ?[A-Za-z]{2,12}"),
}


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = d * 2 - 9 * (d > 4)
        total += d
    return total % 10 == 0


def _emails(text: str) -> Iterator[tuple[int, int]]:
    """Leftmost matches, found from each @ outwards: a local part holds no @, so each match has just one."""
    free = 0
    at = text.find("@")
    while at >= 0:
        start = at
        while start > free and text[start - 1] in _MAIL_CHARS:
            start -= 1
        if start < at and (m := _DOMAIN.match(text, at + 1)):
            yield start, m.end()
            free = m.end()
        at = text.find("@", max(at + 1, free))


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind's place in BASE, end) of the fixed kinds, sorted."""
    out = [(a, 0, b) for a, b in _emails(text)] if "@" in text else []
    for m in _IP.finditer(text):
        if all(len(p.lstrip("0")) <= 3 and int(p) <= 255 for p in m[0].split(".")):
            out.append((m.start(), 1, m.end()))
    for m in _CARD.finditer(text):
        digits = m[0].replace(" ", "").replace("-", "")
        if 12 <= len(digits) <= 19 and luhn(digits):
            out.append((m.start(), 2, m.end()))
    if "+" in text:
        for m in _PHONE.finditer(text):
            if 9 <= sum("0" <= c <= "9" for c in m[0]) <= 15:
                out.append((m.start(), 3, m.end()))
    return sorted(out)


def candidates(text: str) -> list[tuple[int, int, int]]:
    """(start, kind's place in KINDS, end) of all generators' spans; they may overlap."""
    out = []
    for k, kind in enumerate(MORE, len(BASE)):
        if kind == "email_spelled" and "dot" not in text:
            continue
        out += [(m.start(), k, m.end()) for m in _WIDE[kind].finditer(text)]
    return out


_HINTS = tuple(re.compile(p, re.I) for p in (r"key|token|secret|passw|credential|bearer|api", r"tel|phone|call|fax|mobile|cell", r"ssn|social|national|tax", r"iban|account|bank|transfer", r"mail|contact|write|reach"))


def features(text: str, start: int, kind: int, end: int) -> list[float]:
    """Format of the span and its surroundings."""
    s = text[start:end]
    n = len(s)
    left, right = text[max(0, start - 24) : start], text[end : end + 12]
    counts = Counter(s)
    entropy = -sum(c / n * math.log2(c / n) for c in counts.values())
    digits = sum(c.isdigit() for c in s)
    upper, lower = sum(map(str.isupper, s)), sum(map(str.islower, s))
    turns = sum(a.isdigit() != b.isdigit() for a, b in zip(s, s[1:]))
    run = max((len(r) for r in re.findall(r"[a-z]+", s)), default=0)
    if kind == KINDS.index("account"):
        bare = s.replace(" ", "")
        valid = int("".join(str(int(c, 36)) for c in bare[4:] + bare[:4])) % 97 == 1
    elif kind == KINDS.index("national_id"):
        valid = s[:3] not in ("000", "666") and s[0] != "9" and s[4:6] != "00" and s[7:] != "0000"
    else:
        valid = all(c in "0123456789abcdefABCDEF" for c in s)
    return [
        *[float(kind == k) for k in range(len(BASE), len(KINDS))],
        n, digits / n, upper / n, lower / n, entropy, len(counts) / n, turns / n, run,
        sum(c in "-_/+" for c in s), s.count(" "), float(valid), float(s.startswith("AKIA")), float(s[0] == "("),
        *[float(bool(h.search(left))) for h in _HINTS],
        float(left.rstrip()[-1:] in ("=", ":")), float(left[-1:] in ("'", '"')), float(right[:1] in ("'", '"')), float(left[-1:] in ("/", ".", "@")),
    ]


class Boosted:
    """Gradient-boosted regression trees of fixed depth for the logistic loss."""

    def __init__(self, rounds: int = 40, depth: int = 3, rate: float = 0.3, bins: int = 24):
        self.rounds, self.depth, self.rate, self.bins = rounds, depth, rate, bins
        self.trees: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        self.start = 0.0

    def fit(self, x: np.ndarray, y: np.ndarray) -> Boosted:
        cuts = [np.unique(np.quantile(c, np.linspace(0, 1, self.bins + 1)[1:-1], method="lower")) for c in x.T]
        p = y.mean()
        self.start = math.log(p / (1 - p))
        raw = np.full(len(y), self.start)
        for _ in range(self.rounds):
            prob = 1 / (1 + np.exp(-raw))
            g, h = y - prob, prob * (1 - prob)
            size = 2**self.depth - 1
            feature, cut, value = np.zeros(size, int), np.full(size, np.inf), np.zeros(2 * size + 1)
            node = np.zeros(len(y), int)
            for t in range(size):
                here = node == t
                if not here.any():
                    continue
                gt, ht = g[here].sum(), h[here].sum()
                best = 1e-6
                for f, edges in enumerate(cuts):
                    col = x[here, f]
                    for c in edges:
                        low = col <= c
                        gl, hl = g[here][low].sum(), h[here][low].sum()
                        gain = gl * gl / (hl + 1) + (gt - gl) ** 2 / (ht - hl + 1) - gt * gt / (ht + 1)
                        if gain > best:
                            best, feature[t], cut[t] = gain, f, c
                node[here] = 2 * t + 1 + (x[here, feature[t]] > cut[t])
            for leaf in range(size, 2 * size + 1):
                here = node == leaf
                if here.any():
                    value[leaf] = self.rate * g[here].sum() / (h[here].sum() + 1)
            raw += value[node]
            self.trees.append((feature, cut, value))
        return self

    def score(self, x: np.ndarray) -> np.ndarray:
        raw = np.full(len(x), self.start)
        for feature, cut, value in self.trees:
            node = np.zeros(len(x), int)
            for _ in range(self.depth):
                node = 2 * node + 1 + (x[np.arange(len(x)), feature[node]] > cut[node])
            raw += value[node]
        return 1 / (1 + np.exp(-raw))


def training_set(rows: int = TRAIN_ROWS, seed: int = 7) -> tuple[np.ndarray, np.ndarray]:
    """Labelled candidates: templates of personal data and of look-alikes, inside invented sentences."""
    rng = random.Random(seed)
    pick = lambda alphabet, n: "".join(rng.choice(alphabet) for _ in range(n))
    lower, upper, digit, hexa = "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789", "0123456789abcdef"
    word = lambda: pick(lower, rng.randint(2, 9))
    filler = lambda: " ".join(word() for _ in range(rng.randint(2, 5)))

    def iban() -> str:
        body = pick(digit, rng.choice((12, 14, 16, 18)))
        land = pick(upper, 2)
        check = 98 - int("".join(str(int(c, 36)) for c in body + land + "00")) % 97
        s = f"{land}{check:02d}{body}"
        return " ".join(s[i : i + 4] for i in range(0, len(s), 4)) if rng.random() < 0.5 else s

    real = (
        lambda: "AKIA" + pick(upper + digit, 16),
        lambda: rng.choice(('token = "%s"', "api_key: %s", "secret=%s", 'password = "%s"', "%s")) % pick(hexa, rng.choice((32, 40, 64))),
        lambda: rng.choice(('token = "%s"', "key=%s", "bearer %s", "%s")) % pick(lower + upper + digit, rng.randint(24, 48)),
        lambda: rng.choice(("sk-", "ghp_", "xoxb-", "AIza")) + pick(lower + upper + digit, rng.randint(24, 40)),
        lambda: rng.choice(("call ", "tel ", "phone: ", "")) + rng.choice(("(%s) %s-%s", "%s-%s-%s", "%s.%s.%s", "(%s) %s-%s")) % (pick("23456789", 3), pick(digit, 3), pick(digit, 4)),
        lambda: rng.choice(("ssn ", "social security ", "")) + f"{rng.randint(1, 899):03d}-{rng.randint(1, 99):02d}-{rng.randint(1, 9999):04d}",
        lambda: rng.choice(("iban ", "account ", "")) + iban(),
        lambda: f"{word()} {rng.choice(('(at)', '[at]'))} {word()} {rng.choice(('(dot)', '[dot]'))} {rng.choice(('com', 'org', 'net'))}",
    )
    fake = (
        lambda: "-".join([word(), word(), word(), pick(digit, 2)]),
        lambda: "_".join([word(), word(), word(), pick(digit, 1)]),
        lambda: "/".join([word(), word(), word(), pick(digit, 4)]),
        lambda: f"20{pick(digit, 2)}-0{rng.randint(1, 9)}-1{pick(digit, 1)}-{word()}-{word()}",
        lambda: pick(digit, rng.randint(16, 30)),
        lambda: word() + pick(lower, 12) + pick(digit, 1),
        lambda: rng.choice(("order ", "part ", "item ")) + f"{pick(digit, 3)} {pick(digit, 3)} {pick(digit, 4)}",
        lambda: f"{rng.choice(('000', '666', '9' + pick(digit, 2)))}-{pick(digit, 2)}-{pick(digit, 4)}",
        lambda: "part " + pick(upper, 2) + pick(digit, 2) + pick(upper + digit, rng.choice((8, 12))),
        lambda: f"{word()} at {word()} dot {word()}",
        lambda: "=" * 3 + pick("-_", 20) + pick(digit, 1),
    )
    x, y = [], []
    while len(y) < rows:
        good = rng.random() < 0.5
        shown = rng.choice(real if good else fake)()
        head = filler() + " "
        text = f"{head}{shown} {filler()}."
        for span in candidates(text):
            if span[0] < len(head) + len(shown) and span[2] > len(head):
                x.append(features(text, *span))
                y.append(float(good))
    return np.array(x), np.array(y)


_MODEL: list = []


def model() -> tuple[Boosted, dict[int, float]]:
    """The trees and each kind's threshold: the least score whose held-out precision reaches PRECISION."""
    if not _MODEL:
        x, y = training_set()
        half = len(y) // 2
        trees = Boosted().fit(x[:half], y[:half])
        held, truth = trees.score(x[half:]), y[half:]
        at = {}
        for k in range(len(BASE), len(KINDS)):
            own = x[half:, k - len(BASE)] == 1
            s, t = held[own], truth[own]
            order = np.argsort(-s, kind="stable")
            right = np.cumsum(t[order]) / np.arange(1, len(order) + 1)
            ok = np.flatnonzero(right >= PRECISION)
            at[k] = max(0.5, float(s[order][ok[-1]])) if len(ok) else 1.1
        _MODEL.append((trees, at))
    return _MODEL[0]


def find(text: str | None, fitted: tuple[Boosted, dict[int, float]]) -> tuple[list[tuple[int, int, int]], list[tuple[int, int, int]]]:
    """Base spans, and all spans with the accepted candidates, each sorted by start and kind."""
    text = text or ""
    base = base_spans(text)
    wide = candidates(text)
    if not wide:
        return base, base
    trees, at = fitted
    scores = trees.score(np.array([features(text, *c) for c in wide]))
    taken = [(a, b) for a, _, b in base]
    more = []
    for s, (a, k, b) in sorted(((s, c) for s, c in zip(scores.tolist(), wide) if s >= at[c[1]]), key=lambda x: (-x[0], x[1][0], -x[1][2], x[1][1])):
        if all(b <= u or a >= v for u, v in taken):
            taken.append((a, b))
            more.append((a, k, b))
    return base, sorted(base + more)


def spelled(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)


def detect(df: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """Per row: doc_id, counts of the base kinds, a digest of the base spans and all spans as text."""
    fitted = model()
    source = df.select(F.col(doc_id).alias("doc_id"), F.col(text).cast("string").alias("text"))
    kind = source.schema["doc_id"].dataType.simpleString()
    names = ["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [find(t.as_py(), fitted) for t in batch.column(1)]
            n = [pa.array([sum(s[1] == k for s in base) for base, _ in found], pa.int64()) for k in range(len(BASE))]
            digest = [hashlib.sha256(spelled(base).encode()).hexdigest() for base, _ in found]
            yield pa.RecordBatch.from_arrays([batch.column(0), *n, pa.array(digest, pa.string()), pa.array([spelled(every) for _, every in found], pa.string())], names)

    return source.mapInArrow(run, f"doc_id {kind}, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string")


def redact(df: DataFrame, text: str = "text") -> DataFrame:
    """The rows with every span of ``text`` replaced by its kind in brackets; other columns stay, null stays null."""
    fitted = model()
    cols = df.columns
    body = free_name("__text", cols)
    source = df.withColumn(body, F.col(text).cast("string"))

    def clean(t: str | None) -> str | None:
        if t is None:
            return None
        out, at = [], 0
        for a, k, b in find(t, fitted)[1]:
            if b <= at:
                continue
            out += [t[at : max(a, at)], f"[{KINDS[k].upper()}]"]
            at = b
        return "".join([*out, t[at:]]) if out else t

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            new = pa.array([clean(t.as_py()) for t in batch.column(len(cols))], pa.string())
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], new], [*cols, body])

    done = source.mapInArrow(run, source.schema)
    return done.select(*[F.col(body).alias(text) if c == text else F.col(c) for c in cols])
