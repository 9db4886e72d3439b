"""Operator 6: secret scans.

Three plain patterns (assignments, access keys, hexadecimal runs) give the base
spans. The token-efficiency test adds spans of its own: a run of key characters
that a byte-pair vocabulary needs many tokens for, few characters to a token, is
random, since such a vocabulary has long tokens for anything people write.
Every run of 16 characters is tested, wherever it stands, also one that a base
span covers in part; of those that look random, only what is recognised as a
digest of known length, a UUID, a number, an e-mail address or words, numbers and
digests joined by separators is left out.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tandem.llm.common import released, table
from tandem.llm.packing import tokenizer_path

KINDS = ("assign", "access", "hex", "random")
_ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.ASCII | re.IGNORECASE)
_ACCESS = re.compile(r"AKIA[A-Z0-9]{14,}")
_HEX = re.compile(r"[0-9a-f]{16,}")
_RUN = re.compile(r"[A-Za-z0-9+/_=-]{16,}")
_PART = re.compile(r"[^/=]{16,}")
#: Characters per token below which a run is random. Base64 keys have about
#: 1.4, hexadecimal 1.6, words and identifiers over 3.
RATIO = 2.2
#: Runs under 20 characters have few tokens, so theirs must be shorter still.
SHORT, SHORT_RATIO = 20, 1.75
#: Lengths of usual hexadecimal digests: MD5, SHA-1, SHA-2 and their kin.
_DIGESTS = {32, 40, 48, 56, 64, 96, 128}
_DIGEST = re.compile(r"[0-9a-f]+|[0-9A-F]+")
_UUID = re.compile(r"[0-9A-Fa-f]{8}(-[0-9A-Fa-f]{4}){3}-[0-9A-Fa-f]{12}")
_SEPARATORS = re.compile(r"[-_+/=]+")
_NAMED = re.compile(r"([a-z]+|[A-Z][a-z]*|[A-Z]+)?[0-9]*")
#: What stands left of a run in the same address or link, if anything does.
_LEFT = re.compile(r"""[^\s"'<>()\[\]{},;|`]*\Z""")
_LOCAL = re.compile(r"[A-Za-z0-9.%+_-]*\Z")
_HOST_LEFT = re.compile(r"[A-Za-z0-9.%+_-]+@[A-Za-z0-9.-]*\Z")
_HOST_RIGHT = re.compile(r"@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
_LOOK = 256
_memo: dict[str, float] = {}
_encoders: dict[str, object] = {}
_MEMO = 200_000


def encoder(path: str):
    """A tiktoken encoding of a vocabulary file of base64 tokens and ranks."""
    if path not in _encoders:
        from tandem import _tokenizer_assets
        import tiktoken

        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        _encoders[path] = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    return _encoders[path]


def characters_per_token(run: str, path: str) -> float:
    known = _memo.get(run)
    if known is None:
        if len(_memo) >= _MEMO:
            _memo.clear()
        # parts, so that the encoder's time stays linear in the run's length
        tokens = sum(len(encoder(path).encode_ordinary(run[k : k + 1024])) for k in range(0, len(run), 1024))
        known = _memo[run] = len(run) / max(1, tokens)
    return known


def excluded(run: str, path: str) -> bool:
    """Known digests, UUIDs, numbers, and two or more parts of which each is a
    number or a word that the vocabulary knows in few tokens."""
    bare = run.strip("=-_+/")
    if _UUID.fullmatch(bare) or (len(bare) in _DIGESTS and _DIGEST.fullmatch(bare)) or not any(c.isalpha() for c in bare):
        return True
    parts = _SEPARATORS.split(bare)
    if len(parts) < 2:
        return False
    for part in parts:
        if len(part) in _DIGESTS and _DIGEST.fullmatch(part):
            continue
        m = _NAMED.fullmatch(part)
        if m is None or (m[1] and len(m[1]) > 2 and characters_per_token(m[1], path) < 2):
            return False
    return True


def in_address(text: str, a: int, b: int) -> bool:
    """Whether text[a:b] is part of an e-mail address, and not of a link's
    credentials (scheme://user:run@host, user:run@host)."""
    left = _LEFT.search(text[max(0, a - _LOOK) : a])[0]
    if "://" in left + text[a : a + 3]:
        return False
    if text[b : b + 1] == "@" and _HOST_RIGHT.match(text[b : b + _LOOK]):
        before = left[: len(left) - len(_LOCAL.search(left)[0])]
        return "/" not in text[a:b] and (not before.endswith(":") or "mail" in before.lower())
    return "/" not in text[a:b] and "=" not in text[a:b] and _HOST_LEFT.search(left) is not None


def random_parts(text: str, a: int, b: int, path: str, ratio: float) -> Iterator[tuple[int, int]]:
    """The run text[a:b] if it is random; else those of its parts between slashes
    and equals signs that are, so that words beside a key don't hide it."""
    if text[a - 1 : a] == ":" and text.startswith("//", a):
        a += 2
    whole = [(a, b)]
    parts = [(a + m.start(), a + m.end()) for m in _PART.finditer(text[a:b])]
    for spans in (whole, parts):
        found = [(s, e) for s, e in spans if e - s >= 16 and characters_per_token(text[s:e], path) < (ratio if e - s >= SHORT else min(ratio, SHORT_RATIO)) and not excluded(text[s:e], path) and not in_address(text, s, e)]
        if found:
            yield from found
            return


def find_spans(text: str, path: str, ratio: float = RATIO) -> list[tuple[int, int, int]]:
    """(start, kind's place in KINDS, end) of every span, in order."""
    spans: list[tuple[int, int, int]] = []
    if ":" in text or "=" in text:
        spans += [(m.start(), 0, m.end()) for m in _ASSIGN.finditer(text) if len(m[2]) >= 12]
    if "AKIA" in text:
        spans += [(m.start(), 1, m.end()) for m in _ACCESS.finditer(text)]
    spans += [(m.start(), 2, m.end()) for m in _HEX.finditer(text)]
    base = sorted(spans)
    starts = None
    for m in _RUN.finditer(text):
        a, b = m.span()
        if starts is None:
            starts = [(s, e) for s, _, e in base]
        if any(s <= a and b <= e for s, e in starts):
            continue  # a base span has it whole
        spans += [(s, 3, e) for s, e in random_parts(text, a, b, path, ratio)]
    return sorted(spans)


def joined(spans: list[tuple[int, int, int]], kinds: int) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in spans if k < kinds)


def scan_secrets(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", tokenizer: str | None = None, ratio: float = RATIO) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans, n_random of every
    row. A null or empty text has no spans; a null id stays null; texts of any
    length are read whole; repeated rows stay, with equal results; other columns
    are ignored; an empty table gives no rows. Spans are of code points, end
    exclusive; of spans that start together the kind listed first comes first, and
    an added span may hold base ones."""
    path = tokenizer or tokenizer_path("byte_bpe_50k.tiktoken")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            counts: list[list[int]] = [[], [], [], []]
            digests, all_spans = [], []
            for text in batch.column(1):
                spans = find_spans(text.as_py() or "", path, ratio)
                for k in range(4):
                    counts[k].append(sum(x[1] == k for x in spans))
                digests.append(hashlib.sha256(joined(spans, 3).encode()).hexdigest())
                all_spans.append(joined(spans, 4))
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, pa.int64()) for c in counts[:3]), pa.array(digests, pa.string()), pa.array(all_spans, pa.string()), pa.array(counts[3], pa.int64())], names=["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans", "n_random"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, n_random long")


MARK = "[secret]"


def redact(docs: DataFrame, text_col: str = "text", tokenizer: str | None = None, ratio: float = RATIO) -> DataFrame:
    """docs with every span of text_col replaced by a mark, spans that overlap by
    one; all else, nulls and repeated rows included, stays as it is."""
    path = tokenizer or tokenizer_path("byte_bpe_50k.tiktoken")
    place = docs.columns.index(text_col)

    def clean(text: str | None) -> str | None:
        spans = find_spans(text, path, ratio) if text else []
        if not spans:
            return text
        parts, at = [], 0
        for s, _, e in spans:
            if s >= at:
                parts += [text[at:s], MARK]
            at = max(at, e)
        return "".join([*parts, text[at:]])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = pa.array([clean(t.as_py()) for t in batch.column(place)], batch.schema.types[place])
            columns = list(batch.columns)
            columns[place] = texts
            yield pa.RecordBatch.from_arrays(columns, schema=batch.schema)
        _memo.clear()

    return docs.mapInArrow(released(run), docs.schema)


def op6_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_secrets(table(spark, sf_dir, "documents"))
