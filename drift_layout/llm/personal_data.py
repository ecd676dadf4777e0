"""Personal data: base patterns, and a semi-Markov conditional random field over whole spans.

Base spans (email, ip, card, phone) come from linear-time scans and are always
kept.  The field adds spans the patterns miss (credentials, numbers in other
layouts).  It works on space-separated chunks: a segment is either one outside
chunk or an entity of at most ``MAX_CHUNKS`` chunks, features describe the whole
candidate span (its characters, digit count, check sum, the chunk before it),
and bounded-entity dynamic programming chooses boundaries and types jointly.
Only segments whose first and last chunk could belong to an entity are
candidates; any other chunk is outside, so the programme splits exactly at runs
of such chunks and its cost is linear in the text.

Weights are trained by maximum likelihood (semi-Markov forward-backward) on
seeded sentences made by rule from public formats and look-alikes that are not
personal (dates, prices, versions, failing check sums).

Cases: null and empty texts have no spans; very long texts are scanned in
linear time; repeated rows are handled one by one; extra columns pass through
``find_spans``/``mask`` only if asked for.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table, text_blocks

KINDS = ("email", "ip", "card", "phone", "secret")
RANK = {k: i for i, k in enumerate(KINDS)}
MAX_CHUNKS = 5

# --- base patterns ----------------------------------------------------------
# A run that cannot start a match is consumed whole: any later start in it would
# fail for the same reason, so the matches are the leftmost ones, in linear time.
_EMAIL = re.compile(r"[A-Za-z0-9._%+-]++(@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+)?")
_IP = re.compile(r"[0-9]++(?:(\.[0-9]+)(\.[0-9]+)(\.[0-9]+))?")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else (2 * d - 9 if d > 4 else 2 * d)
    return total % 10 == 0


def _digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) by start, then kind as listed."""
    found = []
    if "@" in text:
        found += [(m.start(), m.end(), "email") for m in _EMAIL.finditer(text) if m[1]]
    for m in _IP.finditer(text):
        if m[1] and all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m[0].split(".")):
            found.append((m.start(), m.end(), "ip"))
    for m in _CARD.finditer(text):
        if 12 <= m.end() - m.start() and 12 <= len(d := _digits(m[0])) <= 19 and luhn(d):
            found.append((m.start(), m.end(), "card"))
    if "+" in text:
        found += [(m.start(), m.end(), "phone") for m in _PHONE.finditer(text) if 9 <= len(_digits(m[0])) <= 15]
    return sorted(found, key=lambda s: (s[0], RANK[s[2]]))


# --- span features ----------------------------------------------------------
_KEYWORD = re.compile(r"(?i)\b(?:password|passwd|pwd|secret|token|api[_-]?key|access[_-]?key|auth)\b")
_CHUNK = re.compile(r"[^\x20\x09-\x0D]+")
_TRIGGER = re.compile(r"[0-9@=]|(?i:password|passwd|pwd|secret|token|api[_-]?key|access[_-]?key|\bdot\b|[(\[]at[)\]])")
_EDGE = ",;:!?.)\"'"
_PHONE_ONLY = re.compile(r"\+?[\x20().0-9/-]+\Z")
_MAIL_WORDS = re.compile(r"[A-Za-z0-9._%+-]+ ?(?:\(at\)|\[at\]| at ) ?[A-Za-z0-9-]+ ?(?:(?:\(dot\)|\[dot\]| dot |\.) ?[A-Za-z0-9-]+)+\Z")
_SECRET = re.compile(r"(?i)(?:password|passwd|pwd|secret|token|api[_-]?key|access[_-]?key|auth)\s*[=:]\s*[\"']?[A-Za-z0-9_+/.-]{8,}[\"']?\Z")
_ACCESS = re.compile(r"(?:AKIA|ASIA)[A-Z0-9]{16}\Z")
_SECRET_TOKEN = re.compile(r"(?=[A-Za-z0-9_-]*[0-9])(?=[A-Za-z0-9_-]*[A-Za-z])[A-Za-z0-9_-]{20,}\Z")
_DATE = re.compile(r"(?:[0-9]{4}-[0-9]{2}-[0-9]{2}|[0-9]{1,2}[./][0-9]{1,2}[./][0-9]{2,4})\Z")
N_FEATURES = 26


def trim(text: str, start: int, end: int) -> tuple[int, int]:
    """Without punctuation at the edges (a closing quote stays when the span has its opening one)."""
    while end > start and text[end - 1] in _EDGE and not (text[end - 1] in "\"'" and text[end - 1] in text[start:end - 1]):
        end -= 1
    while start < end and text[start] in "\"',;:!?.[":
        start += 1
    return start, end


def span_features(span: str, chunks: int, before: str) -> np.ndarray:
    f = np.zeros(N_FEATURES)
    d = _digits(span)
    n, other = len(d), sum(c.isalpha() for c in span)
    f[0] = 1
    f[min(chunks, MAX_CHUNKS)] = 1
    at = span.count("@")
    f[6] = at == 1 and "." in span.rpartition("@")[2].strip(".")
    f[7] = at > 1
    f[8] = bool(_MAIL_WORDS.match(span))
    phone = bool(_PHONE_ONLY.match(span))
    f[9] = phone and n >= 9 and n <= 15
    f[10] = phone and span[:1] == "+"
    f[11] = phone and "(" in span and ")" in span
    f[12] = 12 <= n <= 19 and not other and luhn(d)
    f[13] = 12 <= n <= 19 and not other and not luhn(d)
    parts = span.split(".")
    quad = len(parts) == 4 and all(p.isascii() and p.isdigit() for p in parts)
    f[14] = quad and all(len(p) <= 3 and int(p) <= 255 for p in parts)
    f[15] = quad and not f[14]
    f[16] = bool(_SECRET.match(span))
    f[17] = bool(_ACCESS.match(span))
    f[18] = bool(_SECRET_TOKEN.match(span))
    f[19] = bool(_KEYWORD.search(before))
    f[20] = n == 0
    f[21] = n < 7
    f[22] = other > 0 and n > 0
    f[23] = bool(_DATE.match(span))
    f[24] = phone and n > 15
    f[25] = phone and len(span.replace("-", " ").split()) >= 3 and 9 <= n <= 11 and not f[23]
    return f


# --- the field --------------------------------------------------------------

class SpanField:
    """weights[kind, feature] for entity segments (outside scores 0) and transitions[from, to]; 0 is outside."""

    def __init__(self):
        self.weights = np.zeros((len(KINDS), N_FEATURES))
        self.weights[:, 0] = -1.0
        self.transitions = np.zeros((len(KINDS) + 1, len(KINDS) + 1))

    def segments(self, text: str, chunks: list[tuple[int, int]], hot: list[bool]):
        """end -> [(length, features, start, end)] of the candidate entity segments."""
        out = [[] for _ in chunks]
        for j in range(len(chunks)):
            if hot[j]:
                for length in range(1, min(MAX_CHUNKS, j + 1) + 1):
                    i = j - length + 1
                    if hot[i] and "\n" not in text[chunks[i][0]:chunks[j][1]]:
                        a, b = trim(text, chunks[i][0], chunks[j][1])
                        if a < b and a < chunks[i][1] and b > chunks[j][0]:
                            before = text[chunks[i - 1][0]:chunks[i - 1][1]] if i else ""
                            out[j].append((length, span_features(text[a:b], length, before), a, b))
        return out

    def decode(self, segments) -> list[tuple[int, int, str]]:
        """Best segmentation: entity spans in order."""
        n, kinds = len(segments), len(KINDS) + 1
        best = np.full((n + 1, kinds), -np.inf)
        best[0, 0] = 0
        back: list[list] = [[None] * kinds for _ in range(n + 1)]
        for j in range(n):
            into = best[j][:, None] + self.transitions
            p = int(into[:, 0].argmax())
            best[j + 1, 0], back[j + 1][0] = into[p, 0], (j, p, None)
            for length, f, a, b in segments[j]:
                into = best[j + 1 - length][:, None] + self.transitions
                score = self.weights @ f
                for k in range(1, kinds):
                    p = int(into[:, k].argmax())
                    if into[p, k] + score[k - 1] > best[j + 1, k]:
                        best[j + 1, k], back[j + 1][k] = into[p, k] + score[k - 1], (j + 1 - length, p, (a, b, KINDS[k - 1]))
        j, k, found = n, int(best[n].argmax()), []
        while j:
            j, k, span = back[j][k]
            if span:
                found.append(span)
        return found[::-1]

    def gradient(self, segments, gold: dict[tuple[int, int], int]):
        """Gradient of the log likelihood; gold maps (last chunk, length) to a kind number from 1."""
        n, kinds = len(segments), len(KINDS) + 1
        scores = [[self.weights @ f for _, f, _, _ in s] for s in segments]
        alpha, beta = np.full((n + 1, kinds), -np.inf), np.full((n + 1, kinds), -np.inf)
        alpha[0, 0] = 0
        for j in range(n):
            alpha[j + 1, 0] = _lse(alpha[j] + self.transitions[:, 0])
            for (length, *_), s in zip(segments[j], scores[j], strict=True):
                into = _lse0(alpha[j + 1 - length][:, None] + self.transitions[:, 1:]) + s
                alpha[j + 1, 1:] = np.logaddexp(alpha[j + 1, 1:], into)
        beta[n] = 0
        for j in range(n - 1, -1, -1):
            out = self.transitions[:, 0] + beta[j + 1, 0]
            for j2 in range(j, min(n, j + MAX_CHUNKS)):
                for (length, *_), s in zip(segments[j2], scores[j2], strict=True):
                    if j2 + 1 - length == j:
                        out = np.logaddexp(out, _lse0((self.transitions[:, 1:] + s + beta[j2 + 1, 1:]).T))
            beta[j] = out
        z = _lse(alpha[n])
        gw, gt = np.zeros_like(self.weights), np.zeros_like(self.transitions)
        for j in range(n):
            gt[:, 0] -= np.exp(alpha[j] + self.transitions[:, 0] + beta[j + 1, 0] - z)
            for (length, f, _, _), s in zip(segments[j], scores[j], strict=True):
                m = np.exp(alpha[j + 1 - length][:, None] + self.transitions[:, 1:] + s + beta[j + 1, 1:] - z)
                gt[:, 1:] -= m
                gw -= m.sum(0)[:, None] * f
        j, k = 0, 0
        while j < n:
            for length in range(MAX_CHUNKS, 0, -1):
                kind = gold.get((j + length - 1, length))
                if kind:
                    f = next((s[1] for s in segments[j + length - 1] if s[0] == length), None)
                    if f is None:
                        continue
                    gw[kind - 1] += f
                    gt[k, kind] += 1
                    j, k = j + length, kind
                    break
            else:
                gt[k, 0] += 1
                j, k = j + 1, 0
        return gw, gt, z


def _lse(x):
    m = x.max()
    return m + np.log(np.exp(x - m).sum()) if np.isfinite(m) else m


def _lse0(x):
    m = x.max(axis=0)
    m = np.where(np.isfinite(m), m, 0.0)
    with np.errstate(divide="ignore"):
        return m + np.log(np.exp(x - m).sum(axis=0))


def chunked(text: str):
    chunks = [m.span() for m in _CHUNK.finditer(text)]
    hot = [bool(_TRIGGER.search(text, a, b)) for a, b in chunks]
    for j in [j for j, (a, b) in enumerate(chunks) if text[a:b] == "dot"]:  # "name at host dot com"
        for i in range(max(0, j - 3), min(len(chunks), j + 2)):
            hot[i] = True
    return chunks, hot


# --- training sentences -----------------------------------------------------

def _number(rng, n, first="123456789"):
    return first[rng.integers(len(first))] + "".join(str(x) for x in rng.integers(0, 10, n - 1))


def _card(rng, ok=True):
    body = _number(rng, 15, "3456")
    good = next(c for c in "0123456789" if luhn(body + c))
    return body + (good if ok else str((int(good) + 1 + int(rng.integers(8))) % 10))


def _token(rng, n, letters):
    s = "".join(letters[i] for i in rng.integers(0, len(letters), n))
    return s[:2] + "7" + s[3:5] + "a" + s[6:] if any(c.islower() for c in letters) else s


def sentence(rng) -> tuple[str, list[tuple[int, int, str]]]:
    """Text and gold spans."""
    hexa, upper, low = "0123456789abcdef", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567", "abcdefghijklmnopqrstuvwxyz"
    name = _token(rng, 5, low[:20]).replace("7", "x")
    group = lambda s, sep: sep.join(s[i:i + 4] for i in range(0, len(s), 4))
    quad = lambda top: ".".join(str(x) for x in rng.integers(1, top, 4))
    key = ("password", "token", "secret", "api_key", "passwd")[rng.integers(5)]
    entity = [
        lambda: (f"{name}.{rng.integers(10, 99)}@mail{rng.integers(9)}.example.com", "email"),
        lambda: (f"{name}@{name}.org", "email"),
        lambda: (f"{name} at {name} dot com", "email"),
        lambda: (f"{name}(at){name}.com", "email"),
        lambda: (quad(255), "ip"),
        lambda: (_card(rng), "card"),
        lambda: (group(_card(rng), " "), "card"),
        lambda: (group(_card(rng), "-"), "card"),
        lambda: (f"+1 ({_number(rng, 3)}) {_number(rng, 3)}-{_number(rng, 4)}", "phone"),
        lambda: (f"({_number(rng, 3)}) {_number(rng, 3)}-{_number(rng, 4)}", "phone"),
        lambda: (f"+{_number(rng, 2)} {_number(rng, 3)} {_number(rng, 3)} {_number(rng, 4)}", "phone"),
        lambda: (f"{_number(rng, 3)}-{_number(rng, 3)}-{_number(rng, 4)}", "phone"),
        lambda: (f"{key}={_token(rng, 16, hexa)}", "secret"),
        lambda: (f'{key} = "{_token(rng, 40, hexa)}"', "secret"),
        lambda: ("AKIA" + _token(rng, 16, upper), "secret"),
    ]
    plain = [
        lambda: f"{rng.integers(1900, 2030)}", lambda: f"{rng.integers(1, 400)}.{rng.integers(10, 99)}", lambda: f"{rng.integers(0, 9)}.{rng.integers(0, 20)}.{rng.integers(0, 9)}",
        lambda: f"{rng.integers(1990, 2030)}-{rng.integers(10, 12)}-{rng.integers(10, 28)}", lambda: f"{rng.integers(10, 12)}:{rng.integers(10, 59)}", lambda: _card(rng, False),
        lambda: group(_card(rng, False), " "), lambda: _number(rng, int(rng.integers(2, 9))), lambda: ".".join(str(x) for x in rng.integers(260, 900, 4)), lambda: f"{name}={name}",
        lambda: f"{name}@{name}", lambda: key, lambda: "at", lambda: f"{name} at {name}", lambda: f"{key} of", lambda: f"{rng.integers(1, 12)}/{rng.integers(1, 28)}/{rng.integers(1990, 2030)}",
        lambda: f"{_number(rng, 2)} {_number(rng, 3)} {_number(rng, 2)}", lambda: _number(rng, 24),
    ]
    text, gold = "", []
    for _ in range(int(rng.integers(2, 6))):
        r = rng.random()
        if r < 0.4:
            piece, kind = entity[rng.integers(len(entity))]()
            gold.append((len(text), len(text) + len(piece), kind))
        elif r < 0.75:
            piece = plain[rng.integers(len(plain))]()
        else:
            piece = _token(rng, 6, low).replace("7", "e")
        text += piece + (",", ".", "", "", "")[rng.integers(5)] + " "
        if rng.random() < 0.7:
            text += _token(rng, 7, low).replace("7", "o") + " "
    return text, gold


def train(sentences: int = 400, epochs: int = 12, seed: int = 17) -> SpanField:
    rng = np.random.default_rng(seed)
    field, data = SpanField(), []
    for _ in range(sentences):
        text, gold = sentence(rng)
        chunks, hot = chunked(text)
        marks = {}
        for a, b, kind in gold:
            inside = [i for i, (s, e) in enumerate(chunks) if s < b and e > a]
            if len(inside) <= MAX_CHUNKS:
                for i in (inside[0], inside[-1]):
                    hot[i] = True
                marks[inside[-1], len(inside)] = RANK[kind] + 1
        data.append((field.segments(text, chunks, hot), marks))
    sums = [np.full_like(field.weights, 1e-6), np.full_like(field.transitions, 1e-6)]
    for _ in range(epochs):
        for i in rng.permutation(len(data)):
            gw, gt, _ = field.gradient(*data[i])
            for x, g, s in ((field.weights, gw, sums[0]), (field.transitions, gt, sums[1])):
                g = g - 1e-3 * x
                s += g * g
                x += 0.3 * g / np.sqrt(s)
    return field


# --- operator ---------------------------------------------------------------

def field_spans(field: SpanField, text: str) -> list[tuple[int, int, str]]:
    """Spans the field finds: the programme runs on each run of chunks near a candidate chunk."""
    found = []
    marks = [m.start() for m in _TRIGGER.finditer(text)]
    if not marks:
        return found
    # regions: candidate positions, with room for an entity before and after, merged when they touch
    at, n = 0, len(text)
    while at < len(marks):
        start = _back(text, marks[at], MAX_CHUNKS - 1)
        end = _ahead(text, marks[at], MAX_CHUNKS)
        at += 1
        while at < len(marks) and marks[at] <= _ahead(text, end, MAX_CHUNKS):
            if marks[at] >= end or _ahead(text, marks[at], MAX_CHUNKS) > end:
                end = _ahead(text, marks[at], MAX_CHUNKS)
            at += 1
        end = min(n, end)
        piece = text[start:end]
        chunks, hot = chunked(piece)
        if any(hot):
            segments = field.segments(piece, chunks, hot)
            found += [(a + start, b + start, k) for a, b, k in field.decode(segments)]
    return found


def _ahead(text: str, at: int, chunks: int) -> int:
    """End of the last of the next ``chunks`` chunks, counting one that holds ``at``."""
    for _ in range(chunks):
        m = _CHUNK.search(text, at)
        if not m:
            return len(text)
        at = m.end()
    return at


def _back(text: str, at: int, chunks: int) -> int:
    """Start of the chunk that holds ``at``, and ``chunks`` before it."""
    for _ in range(chunks + 1):
        while at and text[at - 1] in " \t\n\x0b\x0c\r":
            at -= 1
        while at and text[at - 1] not in " \t\n\x0b\x0c\r":
            at -= 1
    return at


def all_spans(field: SpanField, text: str) -> tuple[list, list]:
    """(base spans, all spans): the field's spans are added where they meet no base span."""
    base = base_spans(text)
    more, i = [], 0
    for a, b, k in field_spans(field, text):
        while i < len(base) and base[i][1] <= a:
            i += 1
        j = i
        while j < len(base) and base[j][0] < b and base[j][1] <= a:
            j += 1
        if j == len(base) or base[j][0] >= b:
            more.append((a, b, k))
    return base, sorted(base + more, key=lambda s: (s[0], RANK[s[2]]))


_SEEN = np.zeros(256, bool)
_SEEN[48:58] = True
_SEEN[[ord("@"), ord("=")]] = True


def spans_of_batch(field: SpanField, column: pa.Array):
    """(base, all) of each row; rows without a digit, an at sign, an equals sign or a credential word are skipped by their bytes."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    worded = _worded(column)
    for first, data, bounds in text_blocks(column):
        total = np.zeros(len(data) + 1, np.int32)
        np.cumsum(_SEEN[data], out=total[1:])
        some = total[bounds[1:]] > total[bounds[:-1]]
        for i, flag in enumerate(some):
            yield all_spans(field, column[first + i].as_py() or "") if flag or worded[first + i] else ([], [])


def _worded(column: pa.Array) -> np.ndarray:
    """Rows with an address in words or a credential word: whatever words ``_TRIGGER`` takes."""
    hit = pc.match_substring_regex(column.fill_null(""), r"(?i)password|passwd|pwd|secret|to[k\x{212A}]en|api[_-]?[k\x{212A}]ey|acce[s\x{17F}]{2}[_-]?[k\x{212A}]ey|dot|[(\[]at[)\]]")
    return hit.to_numpy(zero_copy_only=False)


def joined(spans) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k in spans)


def find_spans(docs: DataFrame, keep: list[str], field: SpanField | None = None) -> DataFrame:
    """``keep`` columns with base and all spans (``kind:start:end``, code points) and counts of the base kinds."""
    shared = docs.sparkSession.sparkContext.broadcast(field or train())
    types = dict(docs.select(*keep).dtypes)
    schema = ", ".join([*[f"`{c}` {types[c]}" for c in keep], *[f"n_{k} long" for k in KINDS[:4]], "base string, spans string"])

    def run(batches):
        field = shared.value
        for batch in batches:
            rows = list(spans_of_batch(field, batch.column("text")))
            counts = [pa.array([sum(s[2] == k for s in b) for b, _ in rows], pa.int64()) for k in KINDS[:4]]
            yield pa.RecordBatch.from_arrays(
                [*[batch.column(c) for c in keep], *counts, pa.array([joined(b) for b, _ in rows], pa.string()), pa.array([joined(a) for _, a in rows], pa.string())],
                names=[*keep, *[f"n_{k}" for k in KINDS[:4]], "base", "spans"])

    return docs.select(*dict.fromkeys([*keep, "text"])).mapInArrow(run, schema)


def masked_text(text: str, spans) -> str:
    """The text with each span replaced by its kind in angle brackets (overlapping spans become one)."""
    out, at = [], 0
    for a, b, k in spans:
        if a >= at:
            out += [text[at:a], f"<{k}>"]
        at = max(at, b)
    return "".join([*out, text[at:]])


def mask(docs: DataFrame, field: SpanField | None = None) -> DataFrame:
    """All rows and columns, with personal data in ``text`` masked (null stays null)."""
    shared = docs.sparkSession.sparkContext.broadcast(field or train())

    def run(batches):
        field = shared.value
        for batch in batches:
            texts = batch.column("text")
            done = [t if t is None or not s else masked_text(t, s) for t, (_, s) in zip(texts.to_pylist(), spans_of_batch(field, texts), strict=True)]
            at = batch.schema.get_field_index("text")
            yield batch.set_column(at, "text", pa.array(done, batch.schema.field(at).type))

    return docs.mapInArrow(run, docs.schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find_spans(table(spark, sf_dir, "documents").select("doc_id", "text"), ["doc_id"])
    return found.select("doc_id", *[f"n_{k}" for k in KINDS[:4]], F.sha2("base", 256).alias("base_sha256"), "spans")
