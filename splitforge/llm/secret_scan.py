"""Secret scans: patterns propose findings, a random forest removes false positives.

Candidates are keys of known shapes, values assigned to telling names, and long mixed
strings. The forest judges each by its length, character transitions, dictionary
coverage, path shape and neighbouring words. The dictionary holds every word that a share of the
documents holds, counted over all of them. The forest is trained on the driver from labelled
findings that a seeded rule writes (key shapes in contexts, and look-alikes: paths,
checksums, identifiers, placeholders, long words), so it is the same on every run over the same table. A
private key counts from its BEGIN line to its END line.

Null and empty texts have no findings; whole texts are scanned; overlapping candidates are
each judged, known shapes also inside longer ones, and merged where they are replaced; equal rows give equal findings; null ids stay null.
"""

from __future__ import annotations

import bisect
import hashlib
import itertools
import math
import re
import string
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import steady

THRESHOLD = 0.5
TREES, DEPTH, LEARN_FINDINGS = 40, 8, 4000
REDACTED = "[SECRET]"
_SEED = 59
#: Documents that hold a word of the dictionary: so many at least, and one of so many of all documents.
LEAST_DOCS, ONE_OF = 3, 6_667
_NAMES = "pass(?:word|wd|phrase|code)?|pwd|secret|token|api[_-]?key|apikey|access[_-]?key|private[_-]?key|client[_-]?secret|auth"
ASSIGNED = re.compile(rf"(?i:{_NAMES})[\"']?\s{{0,3}}(?:=|:|=>)\s{{0,3}}[\"']?(?P<value>[^\s\"',;<>]{{6,}})")
#: Pieces of which each text with a name holds one in lower case.
_NAME_PIECES = ("pass", "pwd", "secret", "token", "key", "auth")
#: Names inside the values of others; these values hold no separator, so that none is read twice.
INNER = re.compile(rf"(?i:{_NAMES})[\"']?\s{{0,3}}(?:=|:|=>)\s{{0,3}}[\"']?(?=(?P<value>[^\s\"',;<>&=:]{{6,}}={{0,2}}))")
MIXED = re.compile(r"(?<![A-Za-z0-9+/_-])[A-Za-z0-9+/_-]{20,}={0,2}")
_DIGIT = re.compile("[0-9]")
#: Known shapes: kind, pieces of which each such text holds one, pattern.
SHAPES = tuple(
    (kind, pieces, re.compile(pattern))
    for kind, pieces, pattern in (
        ("cloud", ("AKIA", "ASIA"), r"(?<![A-Za-z0-9])(?:AKIA|ASIA)[0-9A-Z]{16}(?![A-Za-z0-9])"),
        ("prefixed", ("ghp_", "gho_", "ghu_", "ghs_", "ghr_"), r"(?<![A-Za-z0-9])gh[pousr]_[A-Za-z0-9]{30,}"),
        ("prefixed", ("sk-", "sk_"), r"(?<![A-Za-z0-9])sk[-_](?:live[-_]|test[-_])?[A-Za-z0-9]{20,}"),
        ("prefixed", ("xox",), r"(?<![A-Za-z0-9])xox[abprs]-[A-Za-z0-9-]{10,}"),
        ("prefixed", ("eyJ",), r"(?<![A-Za-z0-9])eyJ[A-Za-z0-9_-]{10,}\.[A-Za-z0-9_.-]{10,}"),
        ("pem", ("-----BEGIN ",), r"-----BEGIN (?P<label>[A-Z0-9 ]{0,30}PRIVATE KEY(?: BLOCK)?)-----"),
    )
)
#: The parts of a key after its BEGIN line: headers, what separates lines (also escaped), and lines.
_KEY_HEADERS = re.compile(r"(?:(?:\s|\\[nr]|[>|#*\"'+])*[A-Za-z][A-Za-z-]{2,30}: [^\n\\]{0,200}(?=[\n\\]))*")
_KEY_GAP, _KEY_LINE = re.compile(r"(?:\s|\\[nr]|[>|#*\"',]|\+(?=\s))+"), re.compile(r"=?[A-Za-z0-9+/]+={0,3}(?![A-Za-z0-9+/=])")
KINDS = ("assigned", "cloud", "prefixed", "pem", "mixed")
#: Frequent short pieces of words, and words that speak for or against a secret.
_PIECES = "the and ing ion tion ent for her ter hat tha ere ate his con res ver all ons nce men ith ted ers pro thi wit are ess not ive was ect rea com eve per int est sta cti ica ist ear ain one our iti rat ein der und sch ich die gen lle que les des est ado cion los del".split()
_FOR = frozenset("key keys secret token password passwd pwd credential credentials auth bearer private access api apikey login aws".split())
_AGAINST = frozenset("sha sha1 sha256 md5 commit checksum digest hash uuid guid revision etag example sample dummy test placeholder id image file path url version build integrity".split())
_PLACEHOLDER = re.compile(r"example|changeme|placeholder|your[_-]?|dummy|sample|redacted|xxxx|\*{3,}|1234567|abcdef|<|\{|\$\(|\$\{", re.I)
_CAMEL = re.compile(r"(?<=[a-z])(?=[A-Z])")
_HEX, _UUID = re.compile(r"[0-9a-fA-F]+"), re.compile(r"[0-9a-fA-F]{8}(?:-[0-9a-fA-F]{4}){3}-[0-9a-fA-F]{12}")
FEATURES = 20
#: Letters of the dictionary's words.
_WORD_SIZES = range(12, 3, -1)


def covered_share(value: str, words: frozenset[str]) -> float:
    """Share of the value's characters that the dictionary's words cover, the longest first at each place."""
    low, at, covered = value.lower(), 0, 0
    if not words:
        return 0.0
    while at < len(low):
        step = next((n for n in _WORD_SIZES if low[at : at + n] in words and at + n <= len(low)), 0)
        covered += step
        at += step or 1
    return covered / max(len(low), 1)


def features(kind: str, value: str, before: str, after: str, words: frozenset[str] = frozenset()) -> list[float]:
    """The numbers that the forest judges a finding by."""
    n = max(len(value), 1)
    classes = ["l" if c.islower() else "u" if c.isupper() else "d" if c.isdigit() else "s" for c in value]
    changes = sum(a != b for a, b in zip(classes, classes[1:], strict=False)) / n
    counts = {c: value.count(c) for c in set(value)}
    entropy = -sum(k / n * math.log2(k / n) for k in counts.values())
    low = value.lower()
    covered = np.zeros(n, bool)
    for piece in _PIECES:
        at = low.find(piece)
        while at >= 0:
            covered[at : at + len(piece)] = True
            at = low.find(piece, at + 1)
    vowels = sum(c in "aeiou" for c in low) / n
    words = re.findall(r"[A-Za-z0-9]+", _CAMEL.sub(" ", before).lower())[-4:]
    following = re.findall(r"[A-Za-z0-9]+", _CAMEL.sub(" ", after).lower())[:3]
    return [
        float(n), changes, entropy, entropy / math.log2(n + 1), float(covered.mean()), vowels,
        classes.count("d") / n, classes.count("u") / n, classes.count("s") / n,
        float(value.count("/")), float(value.count(".") + value.count("-") + value.count("_")) / n,
        float(bool(_HEX.fullmatch(value))), float(bool(_UUID.search(value))), float(bool(_PLACEHOLDER.search(value))),
        float(KINDS.index(kind)), float(sum(w in _FOR for w in words)), float(sum(w in _AGAINST for w in words + following)),
        float(before.endswith(("/", "\\", "://", "."))), max(counts.values(), default=0) / n, covered_share(value, words),
    ]


def key_end(text: str, start: int, label: str) -> int:
    """End of the private key whose BEGIN line ends at ``start``.

    That is its END line's end if one comes before another BEGIN, otherwise the end of the last
    base64 line: lines of 20 characters, shorter ones that are no word, and one after a full line.
    """
    following = text.find("-----BEGIN ", start)
    last = f"-----END {label}-----"
    at = text.find(last, start, following if following >= 0 else len(text))
    if at >= 0:
        return at + len(last)
    end, at, full = start, _KEY_HEADERS.match(text, start).end(), False
    while gap := _KEY_GAP.match(text, at):
        line = _KEY_LINE.match(text, gap.end())
        if not line:
            break
        long = len(line[0]) >= 20
        broken = "\n" in gap[0] or "\\" in gap[0]
        word = re.fullmatch(r"[A-Za-z]?[a-z]+|[A-Z]+|[0-9]+", line[0])
        if not (long or broken and (full or end > start and not word)):
            break
        end, at, full = line.end(), line.end(), long
    return end


def _words(rng: np.random.Generator, n: int) -> str:
    return " ".join("".join(rng.choice(_PIECES, rng.integers(1, 4))) for _ in range(n))


def _key(rng: np.random.Generator, pick: Callable[[str, int], str]) -> str:
    """A private key of several lines; some lack the END line."""
    label = rng.choice(["RSA PRIVATE KEY", "EC PRIVATE KEY", "PRIVATE KEY", "OPENSSH PRIVATE KEY", "ENCRYPTED PRIVATE KEY"])
    body = pick(string.ascii_letters + string.digits + "+/", rng.integers(100, 3300))
    lines = [body[k : k + 64] for k in range(0, len(body), 64)]
    end = [f"-----END {label}-----"] if rng.random() < 0.7 else []
    return rng.choice(["\n", "\\n"]).join([f"-----BEGIN {label}-----", *lines, *end]) + "\n"


#: Places for known shapes inside links, paths and longer values.
_INSIDE = ("https://hooks.example.com/services/{word}/{key}", "https://{word}.example/v1?user={word}&k={key}", "/srv/{word}/{key}", "auth=https://{word}/x?k={key}", "{word}_{key}")


def labelled_findings(rows: int = LEARN_FINDINGS, seed: int = _SEED, words: frozenset[str] = frozenset()) -> tuple[np.ndarray, np.ndarray]:
    """(features, is a secret) of findings written by a rule, half of them secrets; look-alikes are partly made of the dictionary's words."""
    rng = np.random.default_rng(seed)
    listed = np.array(sorted(words) or _PIECES)
    several = lambda n: rng.choice(listed, n).tolist()
    camel = lambda n: "".join(w.capitalize() for w in several(n))
    pick = lambda chars, n: "".join(rng.choice(list(chars), n))
    mixed = string.ascii_letters + string.digits
    secrets = [
        lambda: "AKIA" + pick(string.ascii_uppercase + string.digits, 16),
        lambda: f"{rng.choice(['password', 'passwd', 'pwd', 'secret'])}{rng.choice(['=', ': ', ' = '])}{pick(rng.choice([mixed, '0123456789abcdef', mixed + '!@#%^&*']), rng.integers(8, 24))}",
        lambda: f'{rng.choice(["token", "api_key", "access_key", "client_secret", "auth"])} = "{pick(rng.choice([mixed, "0123456789abcdef"]), rng.integers(16, 48))}"',
        lambda: f'{rng.choice(["apiKey", "ApiKey", "accessKey", "privateKey", "clientSecret", "authToken"])}{rng.choice(["=", ": ", " = ", chr(34) + ": " + chr(34)])}{pick(rng.choice([mixed, "0123456789abcdef"]), rng.integers(6, 24))}',
        lambda: "ghp_" + pick(mixed, 36),
        lambda: rng.choice(["sk_live_", "sk-"]) + pick(mixed, rng.integers(24, 48)),
        lambda: "eyJ" + pick(mixed, 30) + "." + pick(mixed, 40) + "." + pick(mixed, 30),
        lambda: "-----BEGIN RSA PRIVATE KEY-----",
        lambda: _key(rng, pick),
        lambda: f"{rng.choice(['key', 'secret key', 'aws', 'bearer', 'api key'])} {pick(mixed + '+/', 40)}",
    ]
    shapes = [
        secrets[0],
        lambda: rng.choice(["ghp_", "gho_", "ghs_"]) + pick(mixed, 36),
        lambda: rng.choice(["sk_live_", "sk-"]) + pick(mixed, rng.integers(24, 48)),
        lambda: "xoxb-" + pick(string.digits, 12) + "-" + pick(mixed, 24),
        lambda: "eyJ" + pick(mixed, 30) + "." + pick(mixed, 40) + "." + pick(mixed, 30),
    ]
    others = [
        lambda: f"{rng.choice(['commit', 'sha1', 'revision', 'checksum', 'digest'])} {pick('0123456789abcdef', 40)}",
        lambda: f"sha256 {pick('0123456789abcdef', 64)}",
        lambda: "id " + "-".join(pick("0123456789abcdef", k) for k in (8, 4, 4, 4, 12)),
        lambda: f"https://host.example/{'/'.join(''.join(rng.choice(_PIECES, 2)) for _ in range(5))}/{rng.integers(1, 10**6)}",
        lambda: "/" + "/".join("".join(rng.choice(_PIECES, 3)) for _ in range(4)) + f"/v{rng.integers(1, 9)}",
        lambda: f"{rng.choice(['password', 'token', 'secret', 'api_key', 'apiKey', 'accessKey'])}={rng.choice(['changeme', 'your-token-here', 'xxxxxxxxxxxx', 'example123', '<insert-here>', '${SECRET_VALUE}', '********', 'placeholder'])}",
        lambda: f"{rng.choice(['password', 'token', 'secret', 'privateKey'])}: {''.join(rng.choice(_PIECES, rng.integers(2, 5)))}",
        lambda: "".join(rng.choice(_PIECES, 9)) + f"_{rng.integers(0, 99)}",
        lambda: "-" * int(rng.integers(10, 30)) + str(rng.integers(0, 9)) + "-" * 20,
        lambda: pick("0123456789", rng.integers(20, 30)),
        lambda: f"{rng.choice(['password', 'token', 'auth', 'secret', 'api_key', 'pass'])}{rng.choice([': ', '=', ' = '])}{rng.choice(['-', '_', '', '.']).join(several(rng.integers(1, 4)))}",
        lambda: f"{rng.choice(['token', 'auth', 'passwd', 'key'])}: {camel(rng.integers(1, 4))}{rng.choice(['', '()', '.get()', str(rng.integers(0, 99))])}",
        lambda: f"{rng.choice(['-', '_', '/']).join(several(rng.integers(4, 8)))}{rng.choice(['-', '_', '/'])}{rng.integers(0, 9999)}",
        lambda: f"{camel(rng.integers(4, 7))}{rng.integers(0, 99)}",
        lambda: f"{rng.choice(['password', 'secret'])}={rng.choice(['os.environ', 'config', 'settings', 'process.env', 'self', 'getenv'])}{rng.choice(['[', '.', '('])}{'_'.join(several(2)).upper()}",
        lambda: f"{rng.choice(['etag', 'md5', 'uuid', 'hash', 'commit', 'integrity'])}{rng.choice([': ', '=', ' '])}{pick('0123456789abcdef', rng.choice([32, 40, 64]))}",
        lambda: f"{pick('0123456789', 4)}-{pick('0123456789', 2)}-{pick('0123456789', 2)}_{''.join(rng.choice(_PIECES, 5))}",
    ]
    x: list[list[float]] = []
    y: list[int] = []
    while len(x) < rows:
        good = len(x) % 2
        inside = good and rng.random() < 0.2  # there the shape alone is labelled, not what surrounds it
        one = rng.choice(_INSIDE).format(word=_words(rng, 1), key=rng.choice(shapes)()) if inside else rng.choice(secrets if good else others)()
        text = f"{_words(rng, 6)} {one} {_words(rng, 4)}"
        for found in candidates(text):
            if inside and found[2] not in ("cloud", "prefixed"):
                continue
            x.append(features(*found[2:], words))
            y.append(good)
    return np.array(x[:rows]), np.array(y[:rows])


def candidates(text: str) -> Iterator[tuple[int, int, str, str, str, str]]:
    """(start, end, kind, value, text before, text after) of each proposed finding, by place.

    Spans may overlap, and an assigned value that is a known shape is proposed as both.
    Mixed strings within a known shape or equal to an assigned value are left to these.
    """
    found: list[tuple[int, int, str, int]] = []  # start, end, kind, start of the match
    for kind, pieces, pattern in SHAPES:
        if any(x in text for x in pieces):
            for m in pattern.finditer(text):
                found.append((m.start(), key_end(text, m.end(), m["label"]) if kind == "pem" else m.end(), kind, m.start()))
    shapes = sorted((start, end) for start, end, *_ in found)
    furthest = list(itertools.accumulate((end for _, end in shapes), max))
    values = set()
    low = text.lower()
    named = any(x in low for x in _NAME_PIECES)
    for pattern in (ASSIGNED, INNER):
        if not named or pattern is INNER and not values:
            break
        outer = {start for start, _ in values}
        for m in pattern.finditer(text):
            if m.start("value") not in outer:
                values.add(m.span("value"))
                found.append((*m.span("value"), "assigned", m.start()))
    for m in MIXED.finditer(text):
        k = bisect.bisect_right(shapes, (m.start(), len(text))) - 1
        if _DIGIT.search(m[0]) and m.span() not in values and (k < 0 or furthest[k] < m.end()):
            found.append((*m.span(), "mixed", m.start()))
    for start, end, kind, at in sorted(found):
        yield start, end, kind, text[start:end], text[max(0, at - 40) : start], text[end : end + 30]


class Forest:
    """Random forest of probability trees, grown on bootstrap samples."""

    def __init__(self, trees: int = TREES, depth: int = DEPTH, seed: int = _SEED):
        self.trees_wanted, self.depth, self.rng = trees, depth, np.random.default_rng(seed)
        self.trees: list[np.ndarray] = []

    def fit(self, x: np.ndarray, y: np.ndarray) -> Forest:
        for _ in range(self.trees_wanted):
            nodes: list[list[float]] = []
            self._grow(x, y.astype(float), self.rng.integers(0, len(x), len(x)), 0, nodes)
            self.trees.append(np.array(nodes))
        return self

    def _grow(self, x: np.ndarray, y: np.ndarray, rows: np.ndarray, depth: int, nodes: list[list[float]]) -> int:
        me, mean = len(nodes), float(y[rows].mean())
        nodes.append([-1, 0, 0, 0, mean])  # feature, threshold, left, right, probability
        if depth == self.depth or len(rows) < 8 or mean in (0.0, 1.0):
            return me
        best = (mean * (1 - mean) * len(rows) - 1e-9, -1, 0.0)
        for f in self.rng.choice(x.shape[1], max(1, int(math.sqrt(x.shape[1])) + 1), replace=False):
            v = x[rows, f]
            order = np.argsort(v, kind="stable")
            v, labels = v[order], y[rows][order]
            k = np.arange(1, len(v))
            ones = np.cumsum(labels)
            left, right = ones[:-1] / k, (ones[-1] - ones[:-1]) / (len(v) - k)
            cost = np.where(v[1:] > v[:-1], k * left * (1 - left) + (len(v) - k) * right * (1 - right), np.inf)
            at = int(cost.argmin())
            if cost[at] < best[0]:
                best = (float(cost[at]), int(f), float((v[at] + v[at + 1]) / 2))
        if best[1] >= 0:
            go = x[rows, best[1]] <= best[2]
            a = self._grow(x, y, rows[go], depth + 1, nodes)
            b = self._grow(x, y, rows[~go], depth + 1, nodes)
            nodes[me][:4] = [best[1], best[2], a, b]
        return me

    def probability(self, x: np.ndarray) -> np.ndarray:
        total = np.zeros(len(x))
        for tree in self.trees:
            at = np.zeros(len(x), np.int64)
            for _ in range(self.depth):
                f = tree[at, 0].astype(np.int64)
                inner = f >= 0
                left = x[np.arange(len(x)), np.maximum(f, 0)] <= tree[at, 1]
                at = np.where(inner, np.where(left, tree[at, 2], tree[at, 3]).astype(np.int64), at)
            total += tree[at, 4]
        return total / max(len(self.trees), 1)


class Judge:
    """A forest with the dictionary that it was trained with."""

    def __init__(self, words: frozenset[str] = frozenset()):
        self.words = words
        self.forest = Forest().fit(*labelled_findings(words=words))

    def probability(self, found: list[tuple]) -> list[float]:
        """How likely each of the candidates is a secret."""
        flat = [features(*c[2:], self.words) for c in found]
        return self.forest.probability(np.array(flat)).tolist() if flat else []


_JUDGES: dict[frozenset[str], Judge] = {}


def trained(words: frozenset[str] = frozenset()) -> Judge:
    """The judge of a dictionary; the driver keeps the last one."""
    if words not in _JUDGES:
        _JUDGES.clear()
        _JUDGES[words] = Judge(words)
    return _JUDGES[words]


def dictionary(docs: DataFrame) -> frozenset[str]:
    """All words of four to twelve letters that several documents hold; every document is counted.

    The share asked for keeps the rare letters of ids and keys out of the dictionary of a large table, and bounds what
    reaches the driver: ONE_OF words for each different word of a mean document, however many documents there are.
    """
    least = max(LEAST_DOCS, math.ceil(docs.count() / ONE_OF))
    texts = docs.where(F.col("text").isNotNull()).select(F.lower("text").alias("text"))
    words = texts.select(F.explode(F.array_distinct(F.regexp_extract_all("text", F.lit("(?<![a-z0-9])([a-z]{4,12})(?![a-z0-9])"), F.lit(1)))).alias("word"))
    often = words.groupBy("word").agg(F.count("*").alias("docs")).where(F.col("docs") >= least).select("word")
    return frozenset(often.toArrow().column("word").to_pylist())  # a share of the documents holds each


def _judge(judge: Judge, texts: list[str | None]) -> list[list[tuple]]:
    """Per text, (start, end, kind, value, probability) of its candidates; of equal spans the most probable one."""
    found = [list(candidates(t)) if t else [] for t in texts]
    p = iter(judge.probability([c for cs in found for c in cs]))
    out = []
    for cs in found:
        judged: dict[tuple[int, int], tuple] = {}
        for c in cs:
            new = (*c[:4], next(p))
            old = judged.get(c[:2])
            if old is None or new[-1] > old[-1]:
                judged[c[:2]] = new
        out.append(list(judged.values()))
    return out


def _merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """The spans in order, overlapping ones as one."""
    out: list[tuple[int, int]] = []
    for start, end in sorted(spans):
        if out and start < out[-1][1]:
            out[-1] = (out[-1][0], max(end, out[-1][1]))
        else:
            out.append((start, end))
    return out


def findings(docs: DataFrame) -> DataFrame:
    """A row for each candidate: doc_id, start, end_at (characters), kind, probability, is_secret, sha256 of the value."""
    sent = docs.sparkSession.sparkContext.broadcast(trained(dictionary(docs)))  # TREES trees and the dictionary
    names = ["doc_id", "start", "end_at", "kind", "probability", "is_secret", "value_sha256"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steady(batches):
            rows: list[tuple] = []
            for doc, found in zip(batch.column(0).to_pylist(), _judge(sent.value, batch.column(1).to_pylist()), strict=True):
                rows += [(doc, s, e, k, p, p >= THRESHOLD, hashlib.sha256(v.encode()).hexdigest()) for s, e, k, v, p in found]
            kinds = [pa.int64(), pa.int32(), pa.int32(), pa.string(), pa.float64(), pa.bool_(), pa.string()]
            columns = zip(*rows, strict=True) if rows else [[]] * len(names)
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names=names)

    schema = "doc_id long, start int, end_at int, kind string, probability double, is_secret boolean, value_sha256 string"
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, schema)


def redact(docs: DataFrame) -> DataFrame:
    """``docs`` with the secrets in ``text`` replaced; all rows and columns stay."""
    sent = docs.sparkSession.sparkContext.broadcast(trained(dictionary(docs)))  # TREES trees and the dictionary
    place = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steady(batches):
            texts = batch.column(place).to_pylist()
            for k, found in enumerate(_judge(sent.value, texts)):
                secrets = _merged([(s, e) for s, e, _, _, p in found if p >= THRESHOLD])
                for s, e in reversed(secrets):
                    texts[k] = texts[k][:s] + REDACTED + texts[k][e:]
            columns = list(batch.columns)
            columns[place] = pa.array(texts, pa.string())
            yield pa.RecordBatch.from_arrays(columns, names=batch.schema.names)

    schema = T.StructType([T.StructField(f.name, T.StringType() if f.name == "text" else f.dataType) for f in docs.schema.fields])
    return docs.mapInArrow(run, schema)
