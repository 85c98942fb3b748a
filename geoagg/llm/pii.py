"""Personal data: fixed patterns plus spans found by weak supervision.

Four base patterns are always reported. Beside them, every token with a digit, "@" or
"=" is a candidate (what follows its first "=", with any padding; inside quotes, what
they enclose), and so is the token after a secret word that ends in ":" or "="; on
these labelers vote: base patterns, a checksum, gazetteers of words before it, context,
look and length. Votes and features of all documents are counted as a histogram, whose
size depends on their number only. Expectation-maximisation on it estimates how often
each labeler is right. Which class is personal is not left to chance: what the base
patterns cover is known to be, and every labeler starts out better than a coin. The
posteriors train a logistic span classifier over features of the token and its context;
its table (128 kB) is broadcast for the second pass.

All scans are linear in the text: runs are found once and never retried from inside.

Defined results: null and empty texts have no spans; repeated rows are judged each;
overlapping added spans yield to base spans; an empty table gives an empty result (and
a classifier that adds nothing); extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
from collections import Counter
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from geoagg.llm.common import id_text, table

# The base patterns and the order of their kinds.
KINDS = ("email", "ip", "card", "phone", "secret", "id")
LOCAL_CHARS = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]+){3}")
CARD = re.compile(r"[0-9](?:[ -]?[0-9])+")
PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")

DIGIT = re.compile(r"[0-9]")
ANCHOR = re.compile(r"[0-9@=]")
#: Base64 that ends in padding, which is no assignment.
PADDED = re.compile(r"(?:[A-Za-z0-9+/_-]{4})+(?:[A-Za-z0-9+/_-]{2}==|[A-Za-z0-9+/_-]{3}=)")
TOKEN = re.compile(r"\S+")
SECRET_WORDS = ("password", "passwd", "pwd", "token", "secret", "key", "auth", "credential")
PERSON_WORDS = ("mail", "phone", "tel", "call", "contact", "card", "account", "iban", "ssn", "passport", "born", "user")
#: Texts without these have no candidates.
MAYBE = re.compile(r"[0-9@=:]")
PLAIN_WORDS = ("version", "license", "section", "page", "chapter", "figure", "year", "copyright", "no.", "vol", "order", "item")
EDGE = "\"'`,.;:!?()[]{}<>"
QUOTES = "\"'`"
#: A run of one sign after a value is no part of it.
TRAIL = re.compile(r"([^\w\s])\1{2,}$")
NOT_NAME = re.compile(r"[^a-z0-9_-]")
VERSION = re.compile(r"[vV]?[0-9]+(?:\.[0-9]+){0,2}|[0-9]{1,2}[-/.][0-9]{1,2}[-/.][0-9]{2,4}|[0-9]{4}-[0-9]{2}-[0-9]{2}")
HEX = frozenset("0123456789abcdefABCDEF")
FEATURES = 14
SHAPES = 1 << FEATURES
LABELERS = 7


def emails(text: str) -> list[tuple[int, int]]:
    out, done, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in LOCAL_CHARS:
            start -= 1
        match = DOMAIN.match(text, at + 1) if start < at else None
        if match:
            out.append((start, match.end()))
        done = match.end() if match else at + 1
        at = text.find("@", done)
    return out


def luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if k & 1:
            d = 2 * d - 9 * (d > 4)
        total += d
    return total % 10 == 0


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind number, end) of the four base kinds, in order."""
    out = [(s, 0, e) for s, e in emails(text)] if "@" in text else []
    if DIGIT.search(text):
        out += [(m.start(), 1, m.end()) for m in IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m.group().split("."))]
        for m in CARD.finditer(text):
            digits = m.group().replace(" ", "").replace("-", "")
            if 14 <= len(digits) <= 19 and luhn(digits):
                out.append((m.start(), 2, m.end()))
        if "+" in text:
            out += [(m.start(), 3, m.end()) for m in PHONE.finditer(text) if 10 <= len(DIGIT.findall(m.group())) <= 15]
    return sorted(out)


def announces(word: str) -> bool:
    """Whether a word that ends in ":" or "=" names a secret there."""
    name = NOT_NAME.split(word.lower().rstrip(":=").rstrip("\"'"))[-1]
    return any(w in name for w in SECRET_WORDS)


def value_in(word: str) -> tuple[int, int]:
    """Where in a token its value stands: after the first "=", within quotes, without signs around it."""
    cut = 0
    if "=" in word and not PADDED.fullmatch(word.strip(EDGE)):
        cut = word.index("=")
        cut += len(word[cut:]) - len(word[cut:].lstrip("="))
    rest = word[cut:]
    start = len(rest) - len(rest.lstrip(EDGE))
    opened = rest[start - 1] if start else ""
    end = rest.find(opened, start) if opened and opened in QUOTES else -1
    if end < 0:
        end = len(rest)
        trail = TRAIL.search(rest, start)
        if trail:
            end = trail.start()
        end = max(start, len(rest[:end].rstrip(EDGE)))
    return cut + start, cut + end


def candidates(text: str, base: list[tuple[int, int, int]]) -> Iterator[tuple[int, int, int, int, int]]:
    """(start, end, votes, features, kind number) of each token that may be personal data.

    votes: two bits a labeler (1 for, 2 against, 0 abstains); features: bits.
    """
    if not MAYBE.search(text):
        return
    k, told, labelled = 0, -1, False
    for m in TOKEN.finditer(text):
        word, after = m.group(), labelled
        # A name and its "=" or ":" can also stand apart.
        labelled = word[-1] in ":=" and (announces(word) or (len(word) == 1 and announces(text[max(0, m.start() - 24) : m.start()].rstrip())))
        if not after and not ANCHOR.search(word):
            continue
        low, high = value_in(word)
        if low >= high:
            continue
        start, end = m.start() + low, m.start() + high
        while k < len(base) and base[k][2] <= start:
            k += 1
        in_base = k < len(base) and base[k][0] < end
        if in_base:  # one candidate a base span, whatever tokens it has
            if k == told:
                continue
            told, start, end = k, base[k][0], base[k][2]
        value = text[start:end]
        digits = len(DIGIT.findall(value))
        before = (text[max(0, start - 24) : start]).lower()
        assigned = after or "=" in before[-3:]
        secret = any(w in before for w in SECRET_WORDS)
        person = any(w in before for w in PERSON_WORDS)
        plain = any(w in before for w in PLAIN_WORDS)
        letters = sum(c.isalpha() for c in value)
        hexa = len(value) >= 12 and letters > 0 and digits > 0 and HEX.issuperset(value)
        number = digits >= 14 and digits == len(value)
        valid = number and digits <= 19 and luhn(value)
        version = VERSION.fullmatch(value) is not None and len(value) < 12
        mail = "@" in value[1:]
        votes = [
            1 if in_base else 0,
            1 if valid else 2 if number else 0,
            1 if secret and assigned else 0,
            1 if person else 2 if plain else 0,
            1 if hexa or mail else 2 if version or (digits < 6 and not letters) else 0,
            1 if assigned and len(value) >= 6 else 0,
            2 if len(value) < 6 else 0,
        ]
        code = sum(v << 2 * j for j, v in enumerate(votes))
        bits = (value.count(".") == 3 and digits + 3 == len(value), digits >= 9, letters > 0, hexa, secret, mail, len(value) >= 12, assigned, person, plain, version, number and not valid, valid, len(value) < 6)
        yield start, end, code, sum(bool(x) << j for j, x in enumerate(bits)), 4 if assigned or secret or hexa else 5


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    seen: Counter[tuple[int, int]] = Counter()
    for batch in batches:
        for raw in batch.column(1):
            text = (raw.as_py() or b"").decode("utf-8", "replace")
            if MAYBE.search(text):
                seen.update((votes, shape) for _, _, votes, shape, _ in candidates(text, base_spans(text)))
    yield pa.RecordBatch.from_arrays([pa.array([k[0] for k in seen], pa.int32()), pa.array([k[1] for k in seen], pa.int32()), pa.array(list(seen.values()), pa.int64())], ["votes", "shape", "n"])


def shape_rows(shapes: np.ndarray) -> np.ndarray:
    return np.concatenate([np.ones((shapes.size, 1)), (shapes[:, None] >> np.arange(FEATURES)) & 1], 1).astype(float)


def reliabilities(votes: np.ndarray, n: np.ndarray, rounds: int = 50) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """By expectation-maximisation: posterior of each row, P(vote | class) by labeler, and the class shares.

    The first labeler's votes for are right by definition. The others have a prior in
    which votes for are nine times as frequent in the class as outside of it.
    """
    each = (votes[:, None] >> 2 * np.arange(LABELERS)) & 3
    sure = each[:, 0] == 1
    strength = max(2.0, 0.02 * n.sum())
    prior = strength * np.array([[0.85, 0.03, 0.12], [0.7, 0.27, 0.03]])  # (outside, inside) x (abstains, for, against)
    # A start from the majority: votes for count for, votes against against.
    posterior = np.clip(0.3 + 0.3 * ((each == 1).sum(1) - (each == 2).sum(1)), 0.02, 0.98)
    for _ in range(rounds):
        posterior = np.where(sure, 0.999, posterior)
        weight = np.stack([n * (1 - posterior), n * posterior])
        # What the base patterns cover is settled; the share is that of the other rows.
        share = (weight[:, ~sure].sum(1) + 1) / (n[~sure].sum() + 2)
        chance = np.stack([[[(w * (each[:, j] == v)).sum() for v in range(3)] for j in range(LABELERS)] for w in weight]) + prior[:, None, :]
        chance /= chance.sum(2, keepdims=True)
        # The first labeler knows the base kinds only; that it abstains says nothing.
        log = np.log(share)[:, None] + sum(np.log(chance[:, j])[:, each[:, j]] for j in range(1, LABELERS))
        posterior = 1 / (1 + np.exp(np.clip(log[0] - log[1], -50, 50)))
    return np.where(sure, 0.999, posterior), chance, share


def span_classifier(votes: np.ndarray, shapes: np.ndarray, n: np.ndarray) -> np.ndarray:
    """Probability by shape, from a logistic regression on the posteriors of the votes."""
    if not n.size:
        return np.zeros(SHAPES)
    posterior, _, _ = reliabilities(votes, n)
    x, weight, beta = shape_rows(shapes), n / n.sum(), np.zeros(FEATURES + 1)
    for _ in range(40):  # Newton steps with a small ridge
        p = 1 / (1 + np.exp(-np.clip(x @ beta, -30, 30)))
        gradient = x.T @ (weight * (posterior - p)) - 1e-4 * beta
        hessian = (x * (weight * p * (1 - p))[:, None]).T @ x + 1e-4 * np.eye(FEATURES + 1)
        beta += np.linalg.solve(hessian, gradient)
    return 1 / (1 + np.exp(-np.clip(shape_rows(np.arange(SHAPES)) @ beta, -30, 30)))


def _spans(model) -> Callable:  # noqa: ANN001
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        likely = model.value
        write = lambda spans: ",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in spans)
        for batch in batches:
            for lo in range(0, batch.num_rows, 512):
                part = batch.slice(lo, 512)
                counts, sha, every = [], [], []
                for raw in part.column(1):
                    text = (raw.as_py() or b"").decode("utf-8", "replace")
                    base = base_spans(text)
                    more = []
                    k = 0
                    for start, end, _, shape, kind in candidates(text, base):
                        while k < len(base) and base[k][2] <= start:
                            k += 1
                        if likely[shape] >= 0.5 and not (k < len(base) and base[k][0] < end):
                            more.append((start, kind, end))
                    found = Counter(k for _, k, _ in base)
                    counts.append([found[k] for k in range(4)])
                    sha.append(hashlib.sha256(write(base).encode()).hexdigest())
                    every.append(write(sorted(base + more)))
                columns = np.array(counts, np.int64).reshape(-1, 4)
                yield pa.RecordBatch.from_arrays([part.column(0), *(pa.array(np.ascontiguousarray(columns[:, k])) for k in range(4)), pa.array(sha), pa.array(every)], ["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans"])

    return run


def fit(docs: DataFrame, key: str = "doc_id", text: str = "text") -> np.ndarray:
    """Probability by shape, from the votes on all documents."""
    seen = id_text(docs, key, text).mapInArrow(_count, "votes int, shape int, n long").groupBy("votes", "shape").agg(F.sum("n").alias("n")).collect()
    seen = sorted((r.votes, r.shape, r.n) for r in seen)
    votes, shapes, n = (np.array([r[k] for r in seen], np.int64) for k in range(3))
    return span_classifier(votes, shapes, n.astype(float))


def personal_data(docs: DataFrame, model: np.ndarray | None = None, key: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans of every row of docs."""
    model = fit(docs, key, text) if model is None else model
    schema = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string"
    return id_text(docs, key, text).withColumnRenamed(key, "doc_id").mapInArrow(_spans(docs.sparkSession.sparkContext.broadcast(model)), schema)


def op9_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return personal_data(table(spark, sf_dir, "documents"))


def base_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op9_pii without the spans that only the method finds, which SQL can express."""
    return op9_pii(spark, sf_dir).drop("spans")
