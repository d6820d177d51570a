"""Secret scans: candidates from character runs and assignments, false positives removed by a random forest.

Candidates are long runs of key characters (a name and the ``=`` behind it are
not part of the value), web tokens, private keys, and values of six characters
or more that are assigned to a name like ``password`` or ``api_key``.  The
forest looks at a candidate's length, its character transitions (how likely its
letters follow each other in words, and how often the kind of character
changes), how much of it dictionary words cover, the path it stands in and the
words around it.  It is trained from labelled findings: lines with marked
secrets go through the same candidate search as documents do, and a candidate
is labelled by whether it is the marked part.  No table labels secrets, so the
default lines come from a seeded generator of public key formats and of what is
mistaken for them; others can be passed.
"""

from __future__ import annotations

import json
import math
import re
from collections.abc import Iterable, Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nestbag.llm.arrow import as_bytes, own_name, pieces

_RUN = re.compile(
    rb"-----BEGIN [A-Z ]*PRIVATE KEY-----(?:[A-Za-z0-9+/=\s:,\-]{0,16384}?-----END [A-Z ]*PRIVATE KEY-----)?"
    rb"|(?<![A-Za-z0-9_\-])eyJ[A-Za-z0-9_\-]{8,}\.[A-Za-z0-9_\-]{8,}\.[A-Za-z0-9_\-]{4,}"
    rb"|(?<![A-Za-z0-9_+/\-])[A-Za-z0-9_+/\-]{20,}(?:={1,2}(?![A-Za-z0-9_+/=\-\"']))?"
)
_ASSIGNED = re.compile(
    rb"(?i)(?:passw(?:or)?d|pwd|passphrase|secret|token|credential|auth|(?:api|access|private|client|signing)[_\- ]?key)s?(?:[_\-][a-z0-9]+)*[\"']?[ \t]{0,3}(?::=|=>|=|:)[ \t]{0,3}(?:\"([^\s\"]{6,})\"|'([^\s']{6,})'|([^\s\"'<>,;(){}\[\]]{6,}))"
)
#: Every assignment holds one of these (fixed values).
_ASSIGNED_WORDS = (b"passw", b"pwd", b"passphrase", b"secret", b"token", b"credential", b"auth", b"key")
_WORD = re.compile(rb"[A-Za-z0-9_]+")

#: Word lists (fixed values).
SECRET_WORDS = frozenset("token tokens secret secrets password passwd pwd passphrase apikey api key keys auth authorization bearer credential credentials private access client signing webhook".split())
HARMLESS_WORDS = frozenset("commit sha sha1 sha256 sha512 md5 checksum digest hash etag revision rev uuid guid id integrity version image blob tree parent build trace span session example sample dummy placeholder fake mock fixture changeme".split())
PATH_WORDS = frozenset("test tests testing example examples sample doc docs spec mock mocks fixture fixtures vendor lock node_modules dist demo".split())
PLACEHOLDERS = frozenset("your example sample dummy placeholder changeme insert xxxx todo here fake test redacted".split())
KINDS = (
    ("private-key", re.compile(rb"-----BEGIN")),
    ("cloud-key-id", re.compile(rb"A[KS]IA[0-9A-Z]{16}$")),
    ("forge-token", re.compile(rb"(gh[pousr]_|glpat-)")),
    ("chat-token", re.compile(rb"xox[abprs]-")),
    ("service-key", re.compile(rb"[sr]k[-_](live|test|proj|ant)?")),
    ("web-token", re.compile(rb"eyJ[A-Za-z0-9_\-]+")),
    ("uuid", re.compile(rb"[0-9a-fA-F]{8}(-[0-9a-fA-F]{4}){3}-[0-9a-fA-F]{12}$")),
    ("hex", re.compile(rb"[0-9a-fA-F]+$")),
)

FEATURES = (
    "log length", "bits a character", "letter transitions", "kind changes", "dictionary coverage", "digits", "upper case", "symbols", "distinct", "longest run",
    "only hex", "known prefix", "uuid", "placeholder word", "assigned", "quoted", "secret word before", "harmless word before", "secret word after", "harmless word after", "test path", "code path",
)


@dataclass(frozen=True)
class Finding:
    """A candidate with its surroundings: up to 48 bytes on either side, and the path."""

    candidate: bytes
    before: bytes = b""
    after: bytes = b""
    path: str = ""


class Dictionary:
    """Words of four letters or more, and how often letters follow each other in them."""

    def __init__(self, words: Iterable[str]):
        self.words = frozenset(w for w in words if 4 <= len(w) <= 14 and w.isascii() and w.isalpha())
        pairs = np.ones((26, 26))
        for w in sorted(self.words):
            for a, b in zip(w, w[1:]):
                pairs[ord(a) - 97, ord(b) - 97] += 1
        self.log = np.log(pairs / pairs.sum(1, keepdims=True))

    def transitions(self, letters: str) -> float:
        """Mean log-likelihood of neighbouring letters; log(1/26) if there are none."""
        x = [self.log[ord(a) - 97, ord(b) - 97] for a, b in zip(letters, letters[1:]) if a != " " and b != " "]
        return float(sum(x) / len(x)) if x else -math.log(26)

    def coverage(self, letters: str) -> float:
        """Share of ``letters`` that the longest dictionary words cover, from left to right."""
        at, covered = 0, 0
        while at < len(letters):
            for n in range(min(14, len(letters) - at), 3, -1):
                if letters[at : at + n] in self.words:
                    covered += n
                    at += n
                    break
            else:
                at += 1
        return covered / max(1, len(letters))


def dictionary_from_vocabulary(path: str | None = None) -> Dictionary:
    """Whole words of a public tokenizer's vocabulary file."""
    if path is None:
        from nestbag import _tokenizer_assets

        path = _tokenizer_assets.path("word_bpe_49k.json")
    with open(path, encoding="utf-8") as f:
        vocabulary = json.load(f)["model"]["vocab"]
    return Dictionary(w[:-4] for w in vocabulary if w.endswith("</w>"))


_DICTIONARIES: dict[str | None, Dictionary] = {}


def _dictionary(path: str | None) -> Dictionary:
    if path not in _DICTIONARIES:
        _DICTIONARIES[path] = dictionary_from_vocabulary(path)
    return _DICTIONARIES[path]


def kind_of(candidate: bytes) -> str:
    return next((name for name, p in KINDS if p.match(candidate)), "random")


def features(f: Finding, words: Dictionary) -> list[float]:
    c = f.candidate
    text = c.decode("latin-1")
    n = len(c)
    counts = np.bincount(np.frombuffer(c, np.uint8), minlength=256)
    p = counts[counts > 0] / n
    kinds = ["d" if x.isdigit() else "u" if x.isupper() else "l" if x.islower() else "s" for x in text]
    letters = "".join(x.lower() if x.isalpha() else " " for x in text)
    run = best = 1
    for a, b in zip(text, text[1:]):
        run = run + 1 if a == b else 1
        best = max(best, run)
    kind = kind_of(c)
    before = [w.lower().decode() for w in _WORD.findall(f.before)[-3:]]
    after = [w.lower().decode() for w in _WORD.findall(f.after)[:2]]
    parts = {q for w in before for q in w.split("_")}
    later = {q for w in after for q in w.split("_")}
    path = set(re.split(r"[^a-z0-9_]+", f.path.lower()))
    return [
        math.log(n),
        float(-(p * np.log2(p)).sum()),
        words.transitions(letters),
        sum(a != b for a, b in zip(kinds, kinds[1:])) / n,
        words.coverage(letters.replace(" ", "")) if any(x != " " for x in letters) else 0.0,
        kinds.count("d") / n,
        kinds.count("u") / n,
        kinds.count("s") / n,
        int((counts > 0).sum()) / n,
        best / n,
        float(kind == "hex"),
        float(kind in ("private-key", "cloud-key-id", "forge-token", "chat-token", "service-key", "web-token")),
        float(kind == "uuid"),
        float(any(x in text.lower() for x in PLACEHOLDERS)),
        float(bool(re.search(rb"[=:]\s*[\"']?$", f.before))),
        float(f.before[-1:] in (b'"', b"'") and f.after[:1] in (b'"', b"'")),
        float(bool(parts & SECRET_WORDS)),
        float(bool(parts & HARMLESS_WORDS)),
        float(bool(later & SECRET_WORDS)),
        float(bool(later & HARMLESS_WORDS)),
        float(bool(path & PATH_WORDS)),
        float(bool(re.search(r"\.(py|js|ts|java|go|rb|cfg|ini|env|ya?ml|json|toml|sh)$", f.path.lower()))),
    ]


# --- labelled findings ------------------------------------------------------


@dataclass(frozen=True)
class Line:
    """A text with the part [start, end) that a person marked, whether it is a secret, and where it stood."""

    text: bytes
    start: int
    end: int
    secret: bool
    kind: str = ""
    path: str = ""


#: Kinds of values, secrets first, then what is mistaken for them (names for tests; the formats are public).
SECRET_KINDS = ("hex key", "mixed key", "base64 key", "cloud key id", "forge token", "service key", "web token", "password")
HARMLESS_KINDS = ("revision", "checksum", "uuid", "placeholder", "long word", "class name", "file path", "number", "rule", "variable", "prose value")


def labelled_lines(count: int = 4000, seed: int = 11, kinds: Sequence[str] = (*SECRET_KINDS, *HARMLESS_KINDS)) -> list[Line]:
    """Lines with marked values, half of them secrets, drawn from a seeded generator."""
    rng = np.random.default_rng(seed)
    pick = lambda xs: xs[int(rng.integers(len(xs)))]
    chars = lambda alphabet, n: "".join(alphabet[i] for i in rng.integers(0, len(alphabet), n))
    lower, upper, digits = "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789"
    hexa, alnum = digits + "abcdef", lower + upper + digits
    syllables = "tion ing er re th he an in on at en nd st es or ti ed ha ou ea is it al ar con de la que ment ver ge sch ei un pa vi eau aux cion ado mente osa".split()
    word = lambda: "".join(pick(syllables) for _ in range(int(rng.integers(1, 4))))
    prose = lambda n: " ".join(word() for _ in range(n))
    parts = ["customer", "order", "account", "payment", "request", "factory", "manager", "handler", "settings", "client"]
    names = ["token", "api_key", "secret", "password", "auth_token", "access_key", "client_secret", "API_KEY", "TOKEN", "DB_PASSWORD", "ACCESS_TOKEN", "apiKey"]
    values = {
        "hex key": lambda: (lambda x: x.upper() if rng.random() < 0.2 else x)(chars(hexa, pick([32, 40, 64]))),
        "mixed key": lambda: chars(alnum, int(rng.integers(20, 65))),
        "base64 key": lambda: chars(alnum + "+/", int(rng.integers(28, 70))) + pick(["", "=", "=="]),
        "cloud key id": lambda: pick(["AKIA", "ASIA"]) + chars(upper + digits, 16),
        "forge token": lambda: pick(["ghp_", "gho_", "glpat-"]) + chars(alnum, 36),
        "service key": lambda: pick(["sk-", "sk_live_", "xoxb-"]) + chars(alnum, int(rng.integers(24, 48))),
        "web token": lambda: "eyJ" + chars(alnum, 20) + "." + chars(alnum, 40) + "." + chars(alnum + "-_", 30),
        "password": lambda: pick([word().capitalize() + chars(digits, 3) + pick("!#$%&*"), chars(alnum + "!#$%&*", int(rng.integers(8, 18))), word() + chars(digits, 4)]).ljust(7, "7"),
        "revision": lambda: chars(hexa, 40),
        "checksum": lambda: chars(hexa, pick([32, 40, 64])),
        "uuid": lambda: "-".join(chars(hexa, n) for n in (8, 4, 4, 4, 12)),
        "placeholder": lambda: pick(["your_api_key_goes_here", "x" * 28, "EXAMPLE_TOKEN_PLACEHOLDER", "changeme", "changeme_changeme_changeme", "insert-your-secret-here", "0" * 32, "example-password", "<redacted>", "********"]),
        "long word": lambda: "".join(pick(syllables) for _ in range(int(rng.integers(7, 14)))).ljust(20, "e"),
        "class name": lambda: "".join(pick(parts).capitalize() for _ in range(3)) + "Implementation",
        "file path": lambda: "/".join(word() for _ in range(6)) + "/index",
        "number": lambda: chars(digits, int(rng.integers(20, 30))),
        "rule": lambda: pick("_-=+") * int(rng.integers(20, 60)),
        "variable": lambda: pick(["os.environ.get", "settings.PASSWORD", "get_token_from_store", "process.env.API_KEY", "config.auth.token", "self.password", "None", "request.headers"]).ljust(6, "s"),
        "prose value": lambda: prose(1).ljust(7, "n"),
    }
    leads = {
        "revision": ["commit ", "revision ", "parent ", "tree ", "merge of ", "sha "],
        "checksum": ["sha256: ", "md5=", "checksum ", "digest: ", "etag=", "integrity: "],
        "uuid": ["id: ", "uuid = ", "session ", ""],
        "long word": [""],
        "class name": ["class ", "new ", "import "],
        "file path": ["href=", "path: ", "see ", ""],
        "number": ["id ", "number ", "total "],
        "rule": [""],
    }
    code = ["src/app.py", "config/settings.yaml", ".env", "deploy/run.sh", "web/index.js", "notes.txt", "", "main.go"]
    tests = ["tests/test_api.py", "docs/example.md", "vendor/lib.js", "package.lock", "spec/fixtures/data.json"]
    secret_kinds, harmless_kinds = [k for k in kinds if k in SECRET_KINDS], [k for k in kinds if k in HARMLESS_KINDS]
    out = []
    for i in range(count):
        secret = i % 2 == 0
        kind = pick(secret_kinds if secret else harmless_kinds)
        value = values[kind]()
        close = ""
        if kind in leads:
            lead = pick(leads[kind])
        else:
            name = pick(names) if kind != "password" else pick(["password", "passwd", "DB_PASSWORD", "pwd", "client_secret", "passphrase"])
            close = pick(['"', "'", ""])
            lead = pick([f"{name} = {close}", f"{name}: {close}", f"{name}={close}", f"export {name}={close}", f"{name} := {close}", f'"{name}": {close}'])
            if kind not in ("password", "placeholder", "variable", "prose value") and rng.random() < 0.06:  # some stand without a hint
                lead, close = "", ""
        before, after = prose(int(rng.integers(0, 5))), prose(int(rng.integers(0, 4)))
        before = f"{before} {lead}" if before else lead
        path = pick(code if rng.random() < (0.9 if secret else 0.6) else tests)
        start = len(before.encode())
        out.append(Line(f"{before}{value}{close} {after}".encode(), start, start + len(value.encode()), secret, kind, path))
    return out


def labelled_findings(lines: Sequence[Line] | None = None) -> list[tuple[Finding, int]]:
    """The candidates that the search finds in marked lines; 1 if a candidate is the marked secret."""
    out = []
    for x in labelled_lines() if lines is None else lines:
        for a, f in findings(x.text, x.path):
            b = a + len(f.candidate)
            mostly = 2 * (min(b, x.end) - max(a, x.start)) > max(b - a, x.end - x.start)
            out.append((f, int(x.secret and mostly)))
    return out


# --- random forest ----------------------------------------------------------


@dataclass(frozen=True)
class Forest:
    """Trees as flat tables: feature (-1 in a leaf), threshold, left and right child, share of secrets."""

    trees: tuple[tuple[np.ndarray, ...], ...]

    def score(self, x: np.ndarray) -> np.ndarray:
        total = np.zeros(len(x))
        for feature, threshold, left, right, share in self.trees:
            at = np.zeros(len(x), np.int64)
            while True:
                f = feature[at]
                inner = f >= 0
                if not inner.any():
                    break
                go_left = x[np.arange(len(x)), np.maximum(f, 0)] <= threshold[at]
                at = np.where(inner, np.where(go_left, left[at], right[at]), at)
            total += share[at]
        return total / max(1, len(self.trees))


def _best_split(x: np.ndarray, y: np.ndarray, columns: np.ndarray) -> tuple[float, int, float]:
    """(impurity, column, threshold) of the best cut; the impurity is infinite if none is possible."""
    best = (math.inf, -1, 0.0)
    n, ones = len(y), y.sum()
    for c in columns:
        order = np.argsort(x[:, c], kind="stable")
        v, t = x[order, c], y[order]
        cut = np.flatnonzero(v[1:] > v[:-1])
        if not len(cut):
            continue
        a = np.cumsum(t)[cut]
        m = cut + 1
        gini = a * (m - a) / m + (ones - a) * (n - m - (ones - a)) / (n - m)
        i = int(np.argmin(gini))
        if gini[i] < best[0]:
            best = (float(gini[i]), int(c), float((v[cut[i]] + v[cut[i] + 1]) / 2))
    return best


def fit_forest(x: np.ndarray, y: np.ndarray, *, trees: int = 40, depth: int = 10, leaf: int = 3, seed: int = 3) -> Forest:
    """Bootstrapped trees with a root of the features drawn at each cut."""
    rng = np.random.default_rng(seed)
    d = x.shape[1]
    out = []
    for _ in range(trees):
        rows = rng.integers(0, len(x), len(x))
        table: list[list] = []

        def grow(own: np.ndarray, level: int) -> int:
            at = len(table)
            share = float(y[own].mean()) if len(own) else 0.5
            table.append([-1, 0.0, 0, 0, share])
            if level == depth or len(own) < 2 * leaf or share in (0.0, 1.0):
                return at
            impurity, c, t = _best_split(x[own], y[own], rng.choice(d, max(1, round(math.sqrt(d))), replace=False))
            if not math.isfinite(impurity):
                return at
            low = x[own, c] <= t
            if low.sum() < leaf or (~low).sum() < leaf:
                return at
            a, b = grow(own[low], level + 1), grow(own[~low], level + 1)
            table[at][:4] = [c, t, a, b]
            return at

        grow(rows, 0)
        out.append((np.array([r[0] for r in table]), np.array([r[1] for r in table]), np.array([r[2] for r in table]), np.array([r[3] for r in table]), np.array([r[4] for r in table])))
    return Forest(tuple(out))


def train(labelled: Sequence[tuple[Finding, int]] | None = None, vocabulary: str | None = None, **options) -> Forest:
    labelled = labelled_findings() if labelled is None else labelled
    words = _dictionary(vocabulary)
    return fit_forest(np.array([features(f, words) for f, _ in labelled]), np.array([y for _, y in labelled], dtype=float), **options)


# --- scan -------------------------------------------------------------------


def _spans(raw: bytes) -> list[tuple[int, int]]:
    """[start, end) of the candidates of a text.  An assigned value that holds a run takes its place."""
    runs = [m.span() for m in _RUN.finditer(raw)]
    lower = raw.lower()
    if not any(w in lower for w in _ASSIGNED_WORDS):
        return runs
    values = []
    for m in _ASSIGNED.finditer(raw):
        group = m.lastindex
        a, b = m.span(group)
        if group == 3:
            b = a + len(raw[a:b].rstrip(b".,:!?"))
        if b - a >= 6:
            values.append((a, b))
    out, at = [], 0
    for a, b in values:
        while at < len(runs) and runs[at][1] <= a:
            out.append(runs[at])
            at += 1
        if at < len(runs) and runs[at][0] <= a and runs[at][1] >= b or out and out[-1][1] > a:
            continue
        out.append((a, b))
        while at < len(runs) and runs[at][0] < b:
            at += 1
    return out + runs[at:]


def findings(raw: bytes, path: str = "") -> Iterator[tuple[int, Finding]]:
    """Candidates of a whole text with their byte offsets, in page order."""
    for a, b in _spans(raw):
        yield a, Finding(raw[a:b], raw[max(0, a - 48) : a], raw[b : b + 48], path)


def scan_secrets(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", *, path_col: str | None = None, forest: Forest | None = None, vocabulary: str | None = None, threshold: float = 0.5) -> DataFrame:
    """(id_col, start long, length long, kind, candidate, score double, is_secret boolean) of every candidate.

    ``start`` and ``length`` count UTF-8 bytes.  Candidates that the forest
    takes for false positives stay in the result with ``is_secret`` false.
    Null and empty texts have no candidates; null paths count as empty; rows
    are scanned whole and each for itself, so repeated rows repeat findings.
    Null ids are kept, further columns are not read, an empty table gives no
    findings.  An output column that would be called like ``id_col`` gets an
    underscore behind.
    """
    forest = train(vocabulary=vocabulary) if forest is None else forest
    columns = [F.col(c).alias(f"c{i}") for i, c in enumerate([id_col, text_col, *([path_col] if path_col else [])])]
    made = {"start": T.LongType(), "length": T.LongType(), "kind": T.StringType(), "candidate": T.StringType(), "score": T.DoubleType(), "is_secret": T.BooleanType()}
    schema = T.StructType([T.StructField(id_col, docs.schema[id_col].dataType), *(T.StructField(own_name([id_col], n), t) for n, t in made.items())])

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = _dictionary(vocabulary)
        for batch in pieces(batches):
            paths = batch.column(2).to_pylist() if path_col else [""] * batch.num_rows
            rows = [(i, a, f) for i, raw in enumerate(as_bytes(batch.column(1))) for a, f in findings(raw, str(paths[i] or ""))]
            x = np.array([features(f, words) for _, _, f in rows]).reshape(-1, len(FEATURES))
            score = forest.score(x)
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0).take(pa.array([r[0] for r in rows], pa.int32())),
                    pa.array([r[1] for r in rows], pa.int64()),
                    pa.array([len(r[2].candidate) for r in rows], pa.int64()),
                    pa.array([kind_of(r[2].candidate) for r in rows], pa.string()),
                    pa.array([r[2].candidate.decode("latin-1") for r in rows], pa.string()),
                    pa.array(score, pa.float64()),
                    pa.array(score >= threshold, pa.bool_()),
                ],
                names=schema.names,
            )

    return docs.select(*columns).mapInArrow(run, schema)
