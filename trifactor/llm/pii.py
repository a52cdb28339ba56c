"""Personal data: generators propose spans, boosted trees judge them, calibrated thresholds select.

Four base kinds (email, ip, card, phone) are found by fixed rules and always stay.
Generators with high recall propose further, overlapping spans: key-like runs (letters and digits),
values assigned to names such as "token", written-out mail addresses, national
phone numbers, social security and bank account numbers. Each gets features of
its format and context; gradient-boosted trees, trained here on lines made by a
seeded generator, give a probability. The threshold of each kind is the lowest at
which precision on a second generated set reaches ``PRECISION``. Of overlapping
proposals the most probable stays, and none may overlap a base span.

Null and empty texts have no spans. Offsets are code points, ends exclusive. All
searches take time in proportion to the text, so very long texts are safe.
"""

from __future__ import annotations

import bisect
import hashlib
import math
import random
import re
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

BASE_KINDS = ("email", "ip", "card", "phone")
KINDS = ("secret", "written_email", "local_phone", "ssn", "iban")
TRAIN_LINES = 8000
PRECISION = 0.995
ROUNDS = 60
DEPTH = 4
RATE = 0.3
SEED = 17
#: Letters of a span that features look at.
CLIP = 200

_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[ -]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_LOCAL_LETTERS = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")


def luhn(digits: str) -> bool:
    total = 0
    for k, d in enumerate(reversed(digits)):
        v = int(d) * (1 + k % 2)
        total += v - 9 if v > 9 else v
    return total % 10 == 0


def _octet(part: str) -> bool:
    part = part.lstrip("0")
    return len(part) <= 3 and int(part or 0) <= 255


def find_emails(text: str) -> list[tuple[int, int]]:
    """Leftmost matches: for each @ the run of local letters before it, back to the last match's end at most."""
    out, done, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in _LOCAL_LETTERS:
            start -= 1
        if start < at and (m := _DOMAIN.match(text, at + 1)):
            out.append((start, m.end()))
            done = m.end()
            at = text.find("@", done)
        else:
            done = at + 1  # no later match can begin before this @
            at = text.find("@", at + 1)
    return out


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """(kind, start, end) of the base kinds, by kind as listed, then start."""
    out = [("email", a, z) for a, z in find_emails(text)] if "@" in text else []
    if not any(d in text for d in "0123456789"):
        return out
    out += [("ip", *m.span()) for m in _IP.finditer(text) if all(_octet(p) for p in m[0].split("."))]
    for m in _CARD.finditer(text):
        digits = m[0].replace(" ", "").replace("-", "")
        if 16 <= len(digits) <= 19 and luhn(digits):
            out.append(("card", *m.span()))
    if "+" in text:
        out += [("phone", *m.span()) for m in _PHONE.finditer(text) if 8 <= sum(map(str.isdigit, m[0])) <= 15]
    return out


#: Generators: what they find is proposed, whatever it turns out to be.
_RUN = re.compile(r"(?<![A-Za-z0-9_+/=-])[A-Za-z0-9_+/=-]{16,}+(?![A-Za-z0-9_+/=-])")
_ASSIGNED = re.compile(r"(?<![A-Za-z])[A-Za-z_-]{2,30}+ ?[=:] ?[\"']?([^\s\"',;]{8,}+)")
_WRITTEN = re.compile(r"[A-Za-z0-9._-]{1,64}+ ?[\[(]at[\])] ?[A-Za-z0-9-]{1,64}+(?: ?(?:\.|[\[(]dot[\])]) ?[A-Za-z0-9-]{1,64}+)+")
_NATIONAL = re.compile(r"(?<![0-9+])\(?[0-9]{3}\)?[ .-][0-9]{3}[ .-][0-9]{4}(?![0-9])")
_TRUNK = re.compile(r"(?<![0-9+.-])0[0-9]{2,4} [0-9]{3,4} [0-9]{3,4}(?![0-9])")
_SSN = re.compile(r"(?<![0-9-])[0-9]{3}(?:-[0-9]{2}-| [0-9]{2} )[0-9]{4}(?![0-9-])")
_PASSWORD = re.compile(r"(?i:password|passwd|passphrase|pwd|secret) ?(?:[=:]|is) ?[\"']?([^\s\"',;]{8,}+)")
_PARTED = re.compile(r"(?<![A-Za-z0-9_.-])eyJ[A-Za-z0-9_-]{8,}+\.[A-Za-z0-9_-]{8,}+\.[A-Za-z0-9_-]{8,}+")
_KEY_HEAD, _KEY_TAIL = re.compile(r"-----BEGIN [A-Z ]{0,20}PRIVATE KEY-----"), re.compile(r"-----END [A-Z ]{0,20}PRIVATE KEY-----")
_IBAN = re.compile(r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])")


def proposals(text: str) -> list[tuple[str, int, int]]:
    """Overlapping candidate spans of all further kinds."""
    out = []
    if "PRIVATE KEY-----" in text:  # a whole key with its frame; without an end, the frame's head alone
        ends = [m.end() for m in _KEY_TAIL.finditer(text)]
        for m in _KEY_HEAD.finditer(text):
            at = bisect.bisect_right(ends, m.end())
            out.append(("secret", m.start(), ends[at] if at < len(ends) else m.end()))
    if "eyJ" in text:
        out += [("secret", *m.span()) for m in _PARTED.finditer(text)]
    if any(w in text for w in ("assw", "ASSW", "assp", "ASSP", "pwd", "PWD", "Pwd", "ecret", "ECRET")):
        out += [("secret", *m.span(1)) for m in _PASSWORD.finditer(text)]
    if "[at]" in text or "(at)" in text:
        out += [("written_email", *m.span()) for m in _WRITTEN.finditer(text)]
    digits = any(d in text for d in "0123456789")
    if digits or any(p in text for p in _PREFIXES):
        out += [("secret", *m.span()) for m in _RUN.finditer(text) if m[0].startswith(_PREFIXES) or any(map(str.isdigit, m[0])) and any(map(str.isalpha, m[0]))]
    if digits:
        out += [("secret", *m.span(1)) for m in _ASSIGNED.finditer(text) if any(map(str.isdigit, m[1]))]
        out += [("local_phone", *m.span()) for pattern in (_NATIONAL, _TRUNK) for m in pattern.finditer(text)]
        out += [("ssn", *m.span()) for m in _SSN.finditer(text)]
        out += [("iban", *m.span()) for m in _IBAN.finditer(text)]
    return list(dict.fromkeys(out))


_CUES = {
    "secret": ("token", "secret", "key", "password", "passwd", "pwd", "credential", "auth", "api"),
    "written_email": ("mail", "contact", "write", "reach"),
    "local_phone": ("phone", "tel", "call", "mobile", "fax", "cell"),
    "ssn": ("ssn", "social", "security"),
    "iban": ("iban", "account", "bank", "transfer"),
}
_AGAINST = frozenset(("commit", "sha", "md5", "checksum", "order", "isbn", "version", "uuid", "build", "hash", "invoice", "part", "ref", "http", "https", "img", "figure"))
_PREFIXES = ("AKIA", "ASIA", "ghp_", "gho_", "xox", "sk-", "sk_", "AIza", "eyJ", "-----BEGIN")

FEATURES = (
    *(f"is_{k}" for k in KINDS), "length", "digits", "upper", "lower", "other", "entropy", "changes", "distinct", "hex", "prefix",
    "cue", "any_cue", "against", "assigned", "quoted", "luhn", "groups", "mod97", "after_letter",
)


def features(text: str, kind: str, start: int, end: int) -> list[float]:
    """Format of a span (of its first CLIP letters) and the words and signs around it."""
    s = text[start : min(end, start + CLIP)]
    n = len(s)
    before = text[max(0, start - 40) : start]
    low = before.lower()
    count: dict[str, int] = {}
    for c in s:
        count[c] = count.get(c, 0) + 1
    classes = [0 if c.isdigit() else 1 if c.isupper() else 2 if c.islower() else 3 for c in s]
    digits = "".join(c for c in s if c.isdigit())
    tail = before.rstrip(" \"'")
    words = re.split(r"[^a-z0-9]+", low)
    return [
        *(float(kind == k) for k in KINDS),
        math.log1p(n),
        classes.count(0) / n,
        classes.count(1) / n,
        classes.count(2) / n,
        classes.count(3) / n,
        -sum(v / n * math.log2(v / n) for v in count.values()),
        sum(a != b for a, b in zip(classes, classes[1:], strict=False)) / n,
        len(count) / n,
        float(all(c in "0123456789abcdef" for c in s) or all(c in "0123456789ABCDEF" for c in s)),
        float(s.startswith(_PREFIXES)),
        float(any(w.startswith(c) or w.endswith(c) for w in words if w for c in _CUES[kind])),
        float(any(w.startswith(c) for w in words if w for cues in _CUES.values() for c in cues)),
        float(any(w in _AGAINST for w in words)),
        float(tail.endswith(("=", ":"))),
        float(before[-1:] in "\"'" and before != ""),
        float(bool(digits) and luhn(digits)),
        float(len(re.split(r"[ .-]", s))),
        float(kind == "iban" and _mod97(s)),
        float(before[-1:].isalnum()),
    ]


def _mod97(s: str) -> bool:
    t = s.replace(" ", "")
    t = t[4:] + t[:4]
    return int("".join(str(int(c, 36)) for c in t)) % 97 == 1


@dataclass
class Forest:
    """Gradient-boosted trees of logistic loss: each a full binary tree of ``DEPTH`` splits on (feature, limit)."""

    base: float = 0.0
    splits: list[tuple[np.ndarray, np.ndarray]] = field(default_factory=list)
    leaves: list[np.ndarray] = field(default_factory=list)
    limits: dict[str, float] = field(default_factory=dict)

    def places(self, x: np.ndarray, feature: np.ndarray, limit: np.ndarray) -> np.ndarray:
        node = np.zeros(len(x), int)
        for _ in range(DEPTH):
            node = 2 * node + 1 + (x[np.arange(len(x)), feature[node]] > limit[node])
        return node - (2**DEPTH - 1)

    def chance(self, x: np.ndarray) -> np.ndarray:
        raw = np.full(len(x), self.base)
        for (feature, limit), leaf in zip(self.splits, self.leaves, strict=True):
            raw += leaf[self.places(x, feature, limit)]
        return 1 / (1 + np.exp(-raw))

    def fit(self, x: np.ndarray, y: np.ndarray) -> Forest:
        edges = [np.unique(np.quantile(c, np.linspace(0.03, 0.97, 32))) for c in x.T]
        self.base = math.log(y.mean() / (1 - y.mean()))
        raw = np.full(len(x), self.base)
        for _ in range(ROUNDS):
            p = 1 / (1 + np.exp(-raw))
            g, h = y - p, p * (1 - p)
            feature, limit = np.zeros(2**DEPTH - 1, int), np.full(2**DEPTH - 1, np.inf)
            node = np.zeros(len(x), int)
            for at in range(2**DEPTH - 1):
                own = node == at
                if own.sum() >= 20:
                    feature[at], limit[at] = self._split(x[own], g[own], h[own], edges)
                node[own] = 2 * at + 1 + (x[own, feature[at]] > limit[at])
            place = node - (2**DEPTH - 1)
            leaf = RATE * np.bincount(place, g, 2**DEPTH) / (np.bincount(place, h, 2**DEPTH) + 1)
            raw += leaf[place]
            self.splits.append((feature, limit))
            self.leaves.append(leaf)
        return self

    @staticmethod
    def _split(x: np.ndarray, g: np.ndarray, h: np.ndarray, edges: list[np.ndarray]) -> tuple[int, float]:
        whole, best = g.sum() ** 2 / (h.sum() + 1), (0, math.inf)
        gain = 1e-6
        for k, cuts in enumerate(edges):
            place = np.searchsorted(cuts, x[:, k], side="left")
            left_g, left_h = (np.cumsum(np.bincount(place, v, len(cuts) + 1))[:-1] for v in (g, h))
            score = left_g**2 / (left_h + 1) + (g.sum() - left_g) ** 2 / (h.sum() - left_h + 1) - whole
            if len(score) and score.max() > gain:
                gain, best = score.max(), (k, float(cuts[score.argmax()]))
        return best


def _word(r: random.Random) -> str:
    return "".join(r.choice("abcdefghijklmnoprstuvwyz") for _ in range(r.randint(2, 9)))


def _letters(r: random.Random, alphabet: str, n: int) -> str:
    return "".join(r.choice(alphabet) for _ in range(n))


_UP, _LOW, _DIG, _HEX = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz", "0123456789", "0123456789abcdef"


def made_line(r: random.Random) -> tuple[str, list[tuple[int, int]]]:
    """A line of invented words with something in it, and the spans that are personal or secret."""
    kind = r.randrange(27)
    lead = lead_of(r, kind)
    good = kind < 9 or 18 <= kind < 23
    if kind == 0:
        s = r.choice(("AKIA", "ASIA")) + _letters(r, _UP + _DIG, 16)
    elif kind == 1:
        s = r.choice(("ghp_", "sk-", "sk_live_", "xoxb-", "AIza")) + _letters(r, _UP + _LOW + _DIG, r.randint(24, 40))
    elif kind in (2, 3):
        s = _letters(r, r.choice((_HEX, _UP + _LOW + _DIG, _LOW + _DIG)), r.randint(16, 64) if r.random() < 0.8 else r.randint(64, 400))
        s = s[:-1] + r.choice(_DIG)
    elif kind == 4:
        s = _letters(r, _UP + _LOW + _DIG, r.randint(8, 15)) + r.choice(_DIG) + r.choice("!$#")
    elif kind == 5:
        s = f"{_word(r)}{r.choice((' [at] ', '[at]', ' (at) '))}{_word(r)}{r.choice((' [dot] ', '.', '[dot]'))}{r.choice(('com', 'org', 'net'))}"
    elif kind == 6:
        s = r.choice(("({}) {}-{}", "{}-{}-{}", "{}.{}.{}")).format(_letters(r, "23456789", 3), _letters(r, _DIG, 3), _letters(r, _DIG, 4))
    elif kind == 7:
        s = f"{_letters(r, _DIG, 3)}-{_letters(r, _DIG, 2)}-{_letters(r, _DIG, 4)}"
    elif kind == 8:
        land, rest = r.choice(("DE", "FR", "ES", "GB")), _letters(r, _DIG, r.randint(14, 20))
        check = 98 - int("".join(str(int(c, 36)) for c in rest + land + "00")) % 97
        s = f"{land}{check:02d}{rest}"
        s = s if r.random() < 0.5 else " ".join(s[k : k + 4] for k in range(0, len(s), 4))
    elif kind == 9:
        s = _letters(r, _HEX, r.choice((32, 40, 64)))
    elif kind == 10:
        s = "-".join(_letters(r, _HEX, n) for n in (8, 4, 4, 4, 12))
    elif kind == 11:
        s = "_".join(_word(r) for _ in range(r.randint(3, 5))) + str(r.randint(1, 9999))
    elif kind == 12:
        s = "/".join(_word(r) for _ in range(r.randint(3, 6))) + f"/{r.randint(1, 999)}"
    elif kind == 13:
        s = f"{_letters(r, _DIG, 3)}-{_letters(r, _DIG, 2)}-{_letters(r, _DIG, 4)}" if r.random() < 0.5 else _letters(r, _DIG, r.randint(16, 24))
    elif kind == 14:
        s = f"{_letters(r, _DIG, 3)}.{_letters(r, _DIG, 3)}.{_letters(r, _DIG, 4)}"
    elif kind == 15:
        s = _letters(r, _UP, 2) + _letters(r, _DIG, 2) + _letters(r, _UP + _DIG, r.choice((8, 12, 16)))
    elif kind == 16:
        s = r.choice(("3.14159265", "2024-05-01", "12:30:45.123", "1,024,000", "v2.10.3-rc1", "0.5-1.5mm")) + str(r.randint(1, 99))
    elif kind == 17:
        s = "".join(_word(r) for _ in range(4)) + str(r.randint(0, 9))
    elif kind == 18:
        s = (_word(r) + _word(r) + _word(r))[: r.randint(8, 20)].ljust(8, "x")
    elif kind == 19:
        s = ".".join(["eyJ" + _letters(r, _UP + _LOW + _DIG, r.randint(12, 40)), *(_letters(r, _UP + _LOW + _DIG + "_-", r.randint(12, 60)) for _ in range(2))])
    elif kind == 20:
        name = r.choice(("", "RSA ", "EC ", "OPENSSH "))
        s = f"-----BEGIN {name}PRIVATE KEY-----\n{_letters(r, _UP + _LOW + _DIG + '+/', r.randint(64, 300))}\n-----END {name}PRIVATE KEY-----"
    elif kind == 21:
        s = f"{_letters(r, _DIG, 3)} {_letters(r, _DIG, 2)} {_letters(r, _DIG, 4)}"
    elif kind == 22:
        s = f"0{_letters(r, _DIG, r.randint(2, 4))} {_letters(r, _DIG, r.randint(3, 4))} {_letters(r, _DIG, r.randint(3, 4))}"
    elif kind == 23:
        s = f"{_letters(r, _DIG, 3)} {_letters(r, _DIG, 2)} {_letters(r, _DIG, 4)}"
    elif kind == 24:
        s = f"0{_letters(r, _DIG, r.randint(2, 4))} {_letters(r, _DIG, r.randint(3, 4))} {_letters(r, _DIG, r.randint(3, 4))}"
    elif kind == 25:
        s = (_word(r) + _word(r) + _word(r)).ljust(8, "x")
    else:
        s = _letters(r, _DIG, r.randint(8, 24))
    quote = '"' if kind in (2, 3, 4) and r.random() < 0.5 else ""
    start = len(lead) + len(quote)
    return f"{lead}{quote}{s}{quote} {' '.join(_word(r) for _ in range(r.randint(0, 5)))}", [(start, start + len(s))] if good else []


def lead_of(r: random.Random, kind: int) -> str:
    words = " ".join(_word(r) for _ in range(r.randint(0, 8)))
    cue = {
        18: ("password", "passwd", "pwd", "secret", "passphrase"), 21: ("SSN", "social security", "ssn", "SSN is"), 22: ("phone", "tel", "call", "mobile", "fax"),
        23: ("order", "part", "invoice", "isbn", "ref"), 24: ("order", "part", "invoice", "version", "ref"), 26: ("id", "n", "total", "code", "number"), 25: ("title", "author", "order", "version", "build", "figure"),
        2: ("token", "secret", "api_key", "password", "auth_token", "access key"), 3: ("token", "secret_key", "apikey", "credential", "password"), 4: ("password", "passwd", "pwd"),
        6: ("phone", "tel", "call", "mobile", "cell phone"), 7: ("SSN", "social security", "ssn"),
        9: ("commit", "sha", "md5", "checksum", "hash"), 10: ("uuid", "ref", "order"), 13: ("order", "part", "invoice", "isbn", "ref"), 14: ("version", "part", "build"), 15: ("part", "ref", "order"), 16: ("size", "value", "x", "time", "rate"),
    }
    if kind in (2, 3, 4, 18, 25, 26) and not (kind == 26 and r.random() < 0.5):
        return f"{words} {r.choice(cue[kind])}{r.choice((' = ', '=', ': ', ' is ') if kind in (2, 3) else (' = ', '=', ': '))}".lstrip()
    if kind in cue:
        return f"{words} {r.choice(cue[kind])}{r.choice((' ', ': ', ' = ' if kind == 16 else ' '))}".lstrip()
    return f"{words} " if words else ""


def _made(lines: int, seed: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    r = random.Random(seed)
    rows, marks, kinds = [], [], []
    for _ in range(lines):
        text, spans = made_line(r)
        for kind, a, z in proposals(text):
            rows.append(features(text, kind, a, z))
            marks.append(float((a, z) in spans))
            kinds.append(kind)
    return np.array(rows), np.array(marks), np.array(kinds)


@lru_cache(maxsize=1)
def trained(lines: int = TRAIN_LINES, precision: float = PRECISION, seed: int = SEED) -> Forest:
    """Trees fitted on generated lines, thresholds calibrated on others; made once a process, always the same."""
    x, y, _ = _made(lines, seed)
    forest = Forest().fit(x, y)
    x, y, kinds = _made(lines // 2, seed + 1)
    p = forest.chance(x)
    for kind in KINDS:
        own = np.argsort(-p[kinds == kind], kind="stable")
        sure, good = p[kinds == kind][own], y[kinds == kind][own]
        right = np.cumsum(good) / np.arange(1, len(good) + 1) if len(good) else np.zeros(0)
        fine = np.flatnonzero(right >= precision)
        forest.limits[kind] = max(0.5, float(sure[fine[-1]])) if len(fine) else 1.1
    return forest


def chosen_spans(text: str, base: list[tuple[str, int, int]], forest: Forest) -> list[tuple[str, int, int]]:
    """Proposals above their kind's threshold, most probable first, without overlaps."""
    found = proposals(text)
    if not found:
        return []
    p = forest.chance(np.array([features(text, *c) for c in found]))
    # taken spans do not overlap, so in order of start their ends are in order, too
    taken = sorted((a, z) for _, a, z in base)
    starts, ends = [], []
    for a, z in taken:  # base kinds may overlap each other: as stretches
        if starts and a < ends[-1]:
            ends[-1] = max(ends[-1], z)
        else:
            starts.append(a)
            ends.append(z)
    out = []
    for k in sorted(range(len(found)), key=lambda k: (-p[k], found[k][1], -found[k][2], found[k][0])):
        kind, a, z = found[k]
        if p[k] < forest.limits[kind]:
            continue
        at = bisect.bisect_right(ends, a)  # the first stretch that ends behind the start
        if at == len(ends) or starts[at] >= z:
            starts.insert(at, a)
            ends.insert(at, z)
            out.append(found[k])
    return sorted(out, key=lambda c: (KINDS.index(c[0]), c[1]))


def written(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{z}" for k, a, z in spans)


def find_spans(text: str | None, forest: Forest | None = None) -> tuple[list[tuple[str, int, int]], list[tuple[str, int, int]]]:
    """Base spans and the method's further spans of a whole text."""
    base = base_spans(text or "")
    return base, chosen_spans(text or "", base, forest or trained())


def personal_data(docs: DataFrame) -> DataFrame:
    """doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans: one row for each input row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forest = trained()
        for b in batches:
            rows = []
            for text in b.column(1).to_pylist():
                base, more = find_spans(text, forest)
                counts = [sum(k == kind for k, _, _ in base) for kind in BASE_KINDS]
                rows.append((*counts, hashlib.sha256(written(base).encode()).hexdigest(), written(base + more)))
            columns = list(zip(*rows, strict=True)) if rows else [()] * 6
            kinds = [pa.int64()] * 4 + [pa.string()] * 2
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(c, k) for c, k in zip(columns, kinds, strict=True))], names=["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(
        run, "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string"
    )


def redacted(docs: DataFrame) -> DataFrame:
    """``docs`` with every span of personal data replaced by its kind in angle brackets; other columns as given."""
    place, names = docs.columns.index("text"), docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forest = trained()
        for b in batches:
            texts = []
            for text in b.column(place).to_pylist():
                base, more = find_spans(text, forest)
                at, parts = 0, []
                for kind, a, z in sorted(base + more, key=lambda c: c[1]):
                    if a >= at:
                        parts += [text[at:a], f"<{kind}>"]
                        at = z
                texts.append("".join([*parts, text[at:]]) if parts else text)
            columns = list(b.columns)
            columns[place] = pa.array(texts, columns[place].type)
            yield pa.RecordBatch.from_arrays(columns, names=names)

    return docs.mapInArrow(run, docs.schema)
