"""Secret scan: fixed patterns, widened by dictionary-primed zstandard novelty.

A string near a sensitive word is a candidate. It is compressed with a dictionary made of common identifiers and the text
around it; the bytes it adds, against those of a random string of its length and alphabet, say how little the surroundings
explain it. Random keys stay near such a string, whatever their alphabet; identifiers and prose shrink.
"""

from __future__ import annotations

import bisect
import functools
import random
import re
import string

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_rows

# The patterns of the contract and the shortest reported match of each.
KINDS = ("assign", "access", "hex", "novel")
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]+")
SHORTEST = {"assign": 6, "access": 20, "hex": 24}

#: Words that make their neighbourhood sensitive.
SENSITIVE = re.compile(r"passw|passphrase|secret|token|api_?key|apikey|credential|private_?key|access_?key|bearer|authorization", re.I | re.A)
#: Words as they occur in programs and settings; they prime the compressor.
IDENTIFIERS = (
    "password passwd passphrase secret token access_token refresh_token auth_token api_key apikey api-key client_id client_secret "
    "private_key public_key access_key secret_key session_id cookie authorization Authorization: Bearer Basic username user email "
    "config settings environment variable export default value string number boolean true false null none undefined return "
    "function class def self this import from const let var static final public private protected void int long double float "
    "http https localhost example.com www index.html application/json Content-Type charset utf-8 GET POST PUT DELETE "
    "changeme placeholder your_password_here your_token_here your_api_key_here xxxxxxxxxxxxxxxx abcdefghijklmnopqrstuvwxyz "
    "ABCDEFGHIJKLMNOPQRSTUVWXYZ 0123456789 abcdef0123456789"
)
#: Texts without any of these hold no sensitive word.
HINTS = ("passw", "passphrase", "secret", "token", "api", "credential", "private", "access", "bearer", "authorization")
VALUE = re.compile(r"[A-Za-z0-9+/_=-]+")
#: A candidate's distance from the sensitive word, the text around it that primes the compressor, and its least length, in
#: characters; and the share of a random string's bytes from which on it is a secret.
NEAR, WINDOW, SHORT, RATIO = 64, 512, 16, 0.75
HEX_RUN = re.compile(r"[0-9a-f]{24,}")


def base_spans(text: str) -> list[tuple[int, str, int]]:
    """(start, kind, end) of the fixed patterns, leftmost and non-overlapping in each kind."""
    found = []
    low = text.lower()
    if any(w in low for w in ("password", "passwd", "secret", "token", "apikey", "api_key")):
        found += [(m.start(), "assign", m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= SHORTEST["assign"]]
    if "AKIA" in text:
        found += [(m.start(), "access", m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= SHORTEST["access"]]
    found += [(m.start(), "hex", m.end()) for m in HEX_RUN.finditer(text)]
    return found


#: Alphabets of keys, the smallest that holds a value counts; the marks that join or pad parts of keys do not.
_D, _L, _U = string.digits, string.ascii_lowercase, string.ascii_uppercase
ALPHABETS = tuple(sorted((_D, _D + "abcdef", _D + "ABCDEF", _U + "234567", _L + "234567", _L, _U, _L + _D, _U + _D, _L + _U, _L + _U + _D, _L + _U + _D + "+/"), key=len))
MARKS = str.maketrans("", "", "-_=.")
LONGEST = 4096


def _alphabet(value: str) -> int:
    held = set(value.translate(MARKS))
    return next(k for k, a in enumerate(ALPHABETS) if held.issubset(a))


@functools.lru_cache(65_536)
def random_bytes(length: int, alphabet: int) -> float:
    """Bytes that a random string of the alphabet adds to the identifiers; beyond LONGEST in proportion."""
    if length > LONGEST:
        return random_bytes(LONGEST, alphabet) * length / LONGEST
    return length * marginal_ratio("".join(random.Random(length).choices(ALPHABETS[alphabet], k=length)), "")


def like_words(value: str) -> bool:
    """Letters and marks whose case changes at word starts only or never: no compressor tells an unknown word from a key."""
    letters = [c for c in value if c.isalpha()]
    if any(c.isdigit() for c in value) or not letters:
        return False
    return sum(a.isupper() != b.isupper() for a, b in zip(letters, letters[1:])) < 0.3 * (len(letters) - 1)


def novelty(candidate: str, around: str) -> float:
    """Bytes the candidate adds, for each that a random string of its length and alphabet would add."""
    return marginal_ratio(candidate, around) * len(candidate) / random_bytes(len(candidate), _alphabet(candidate))


def marginal_ratio(candidate: str, around: str) -> float:
    """Compressed bytes that the candidate adds to its surroundings and the identifiers, for each of its bytes."""
    primed = zstandard.ZstdCompressionDict((IDENTIFIERS + " " + around).encode(), dict_type=zstandard.DICT_TYPE_RAWCONTENT)
    press = zstandard.ZstdCompressor(level=19, dict_data=primed, write_content_size=False, write_checksum=False, write_dict_id=False)
    data = candidate.encode()
    return (len(press.compress(data)) - len(press.compress(b""))) / max(1, len(data))


def candidates(text: str, near: int, shortest: int) -> list[tuple[int, int]]:
    """(start, end) of the strings of ``shortest`` value characters and more with a sensitive word within ``near`` characters
    before or behind. A sensitive word inside a string divides it."""
    words = [m.span() for m in SENSITIVE.finditer(text)]
    if not words:
        return []
    starts, ends = [s for s, _ in words], [e for _, e in words]
    found = []
    for m in VALUE.finditer(text):
        at, end = m.span()
        if end - at < shortest:
            continue
        first, last = bisect.bisect_right(ends, at), bisect.bisect_left(starts, end)
        if first == last:
            if (first and at - ends[first - 1] <= near) or (last < len(words) and starts[last] - end <= near):
                found.append((at, end))
            continue
        edges = [at, *(x for w in words[first:last] for x in w), end]
        found += [(a, b) for a, b in zip(edges[::2], edges[1::2]) if b - a >= shortest]
    # Marks at the ends join a value to its name; the value is what lies between them.
    trimmed = ((a + len(text[a:b]) - len(text[a:b].lstrip("=_-")), b) for a, b in found)
    return [(a, b) for a, b in trimmed if b - a >= shortest]


def novel_spans(text: str, taken: list[tuple[int, str, int]], near: int, window: int, ratio: float, shortest: int) -> list[tuple[int, str, int, float]]:
    """(start, kind, end, novelty) of incompressible strings near a sensitive word: what ``taken`` leaves of them."""
    found = []
    low = text.lower()
    if not any(w in low for w in HINTS):
        return found
    covered = sorted((s, e) for s, _, e in taken)
    for at, end in candidates(text, near, shortest):
        parts, begin = [], at
        for s, e in covered:
            if s < end and begin < e:
                parts += [(begin, s)] if begin < s else []
                begin = max(begin, e)
        parts += [(begin, end)] if begin < end else []
        if not parts or like_words(text[at:end]):
            continue
        how = measured(text, at, end, window)
        if how >= ratio:
            found += [(s, "novel", e, how) for s, e in parts]
    return found


def measured(text: str, at: int, end: int, window: int) -> float:
    """Novelty of text[at:end] against what surrounds it."""
    return novelty(text[at:end], text[max(0, at - window) : at] + text[end : end + window])


def _own_value(text: str, span: tuple[int, str, int]) -> tuple[int, int]:
    """The value of a base span: for an assignment what is assigned."""
    s, kind, e = span
    return ASSIGN.match(text, s).span(2) if kind == "assign" else (s, e)


def scored_spans(text: str, near: int = NEAR, window: int = WINDOW, ratio: float = RATIO, shortest: int = SHORT) -> list[tuple[int, str, int, float]]:
    """(start, kind, end, novelty) of all secrets by start, then kind. Base spans are measured too, and stay whatever it says."""
    base = base_spans(text)
    scored = [(s, k, e, measured(text, *_own_value(text, (s, k, e)), window)) for s, k, e in base]
    return sorted(scored + novel_spans(text, base, near, window, ratio, shortest), key=lambda s: (s[0], KINDS.index(s[1])))


def all_spans(text: str, **how) -> list[tuple[int, str, int]]:
    return [s[:3] for s in scored_spans(text, **how)]


def _joined(spans: list[tuple[int, str, int]]) -> str:
    return ",".join(f"{k}:{s}:{e}" for s, k, e in spans)


def redact(text: str, spans: list[tuple[int, str, int]], mark: str = "[SECRET]") -> str:
    """The text with every span replaced, overlapping ones as one."""
    out, at = [], 0
    for s, _, e in sorted(spans):
        if s >= at:
            out += [text[at:s], mark]
        at = max(at, e)
    return "".join([*out, text[at:]])


def find_secrets(docs: DataFrame, text_col: str = "text", near: int = NEAR, window: int = WINDOW, ratio: float = RATIO, shortest: int = SHORT) -> DataFrame:
    """``docs`` with ``spans`` (array of kind, start, end in code points, end exclusive, novelty), ordered by start, then kind.

    Null and empty texts give an empty array. Whole texts are read; a column named ``spans`` is replaced. Of overlapping spans
    of different kinds all are given; a novel string is given without what base spans cover. Repeated rows are scanned each;
    an empty table gives no rows.
    """

    def worker():
        how = {"near": near, "window": window, "ratio": ratio, "shortest": shortest}
        return lambda texts: [([{"kind": k, "start": s, "end": e, "novelty": x} for s, k, e, x in scored_spans(t or "", **how)],) for t in texts]

    kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64()), ("novelty", pa.float64())]))
    return map_rows(docs, F.col(text_col), worker, [("spans", "array<struct<kind:string,start:bigint,end:bigint,novelty:double>>", kind)])


def redact_secrets(docs: DataFrame, text_col: str = "text", near: int = NEAR, window: int = WINDOW, ratio: float = RATIO, shortest: int = SHORT) -> DataFrame:
    """``docs`` with every secret in the text replaced by a mark; null texts stay null, other texts stay as they are."""

    def found(text: str) -> list[tuple[int, str, int]]:
        base = base_spans(text)
        return base + [s[:3] for s in novel_spans(text, base, near, window, ratio, shortest)]

    def worker():
        return lambda texts: [(t if t is None else redact(t, found(t)),) for t in texts]

    columns = docs.columns
    return map_rows(docs, F.col(text_col), worker, [(text_col, "string", pa.string())]).select(*(F.col(f"`{c}`") for c in columns))


def digest_columns(found: DataFrame) -> DataFrame:
    """Counts, digest and joined spans of ``find_secrets``'s result."""
    line = lambda keep: F.concat_ws(",", F.transform(F.filter("spans", keep), lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))))
    count = lambda kind: F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long")
    return found.select(
        "doc_id",
        *(count(k).alias(f"n_{k}") for k in KINDS),
        F.sha2(line(lambda s: s["kind"] != "novel").cast("binary"), 256).alias("base_sha256"),
        line(lambda s: F.lit(True)).alias("spans"),
        F.array_max(F.transform("spans", lambda s: s["novelty"])).alias("top_novelty"),
    )
