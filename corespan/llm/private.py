"""Personal data in text: fixed patterns, and further spans by weak supervision.

Labelers (patterns, word lists, context) vote on candidate spans.  Expectation-maximisation
over the votes estimates how reliable each labeler is, and gives every vote pattern a
probability; a logistic span classifier learns these from the span's own features and
decides.  Votes and features are small bit fields, so a corpus is summed up by the counts of
its (votes, features) patterns: all data take part, and the driver sees patterns only.
"""

from __future__ import annotations

import hashlib
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .quality import logistic
from .scratch import small_batches

BASE_KINDS = ("email", "ip", "card", "phone")
ADDED_KINDS = ("secret", "account", "national_id", "birth_date", "address", "name")
DOMAIN = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
LONG = re.compile(r"[A-Za-z0-9_-]{16,}")
DIGIT = re.compile(r"[0-9]")
LOCAL_BYTES = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")

#: Gazetteers: words that announce something private, and words that announce something public.
PRIVATE_CUES = frozenset("token key secret password passwd pwd apikey bearer auth credential login card visa iban account acct konto cuenta compte ssn phone tel mobile fax pin".split())
PUBLIC_CUES = frozenset("version release commit sha sha1 sha256 md5 revision isbn issn doi rfc license licence chapter page figure table section id ref build".split())

# Gazetteers, fixed values: given names, forms of address, words of streets and of birth, and
# how publicly documented access keys begin.
GIVEN_NAMES = frozenset(
    "james mary john patricia robert jennifer michael linda david elizabeth william barbara richard susan joseph jessica thomas sarah charles karen daniel nancy matthew lisa anthony betty mark helen "
    "hans anna peter maria klaus ursula wolfgang petra stefan sabine andreas monika jean marie pierre jeanne michel françoise philippe monique alain catherine "
    "josé carmen antonio ana manuel isabel francisco dolores juan pilar javier teresa carlos rosa ahmed fatima mohammed aisha wei li ming yuki hiroshi raj priya ivan olga".split()
)
TITLES = ("Mr", "Mrs", "Ms", "Miss", "Dr", "Prof", "Sir", "Herr", "Frau", "Monsieur", "Madame", "Mme", "Señor", "Señora", "Sra")
STREET_WORDS = ("Street", "St", "Avenue", "Ave", "Road", "Rd", "Lane", "Ln", "Drive", "Dr", "Boulevard", "Blvd", "Court", "Ct", "Square", "Terrace", "Way", "Place")
STREET_STARTS = ("rue", "avenue", "boulevard", "place", "calle", "avenida", "plaza", "paseo")
BIRTH_WORDS = frozenset("born birth birthday birthdate dob geboren geburtsdatum geb né née naissance nacido nacida nacimiento".split())
ID_WORDS = frozenset("ssn social security nif dni nie passport ausweis sozialversicherung insurance national identity".split())
NAME_WORDS = frozenset("name named contact author signed dear regards sincerely nom nombre contacto kontakt".split())
KEY_STARTS = ("AKIA", "ASIA", "ghp_", "gho_", "github_pat_", "glpat-", "sk_live_", "sk_test_", "rk_live_", "xoxb-", "xoxp-", "AIza", "ya29", "SG_", "npm_", "pypi-")

_STREETS = "|".join(STREET_WORDS)
#: Further shapes that may be private: kind number and pattern.  All scan in linear time.
SHAPES = (
    (6, re.compile(r"(?<![0-9A-Za-z-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9A-Za-z-])")),
    (7, re.compile(r"(?<![0-9./-])(?:[0-9]{1,2}[./-][0-9]{1,2}[./-](?:19|20)[0-9]{2}|(?:19|20)[0-9]{2}-[0-9]{2}-[0-9]{2})(?![0-9./-]*[0-9])")),
    (8, re.compile(rf"(?<![0-9A-Za-z])[0-9]{{1,5}} (?:[A-Z][a-z]{{1,20}} ){{1,3}}(?:{_STREETS})(?![A-Za-z])")),
    (8, re.compile(rf"(?<![0-9A-Za-z])[0-9]{{1,5}}, (?:{'|'.join(STREET_STARTS)}) (?:d[eu] |de la |des )?[A-Z][^\W\d_]{{1,20}}")),
    (8, re.compile(r"(?<![^\W\d_])[A-ZÄÖÜ][a-zäöüß]{2,20}(?:straße|strasse|weg|platz|allee) [0-9]{1,4}(?![0-9])")),
)
_CAPITALISED = r"(?:(?:Mr|Mrs|Ms|Dr|Prof)\.|[A-ZÀ-Þ][^\W\d_]{1,20})"
NAMED = re.compile(rf"(?<![^\W\d_]){_CAPITALISED}(?: {_CAPITALISED}){{1,4}}(?![^\W\d_])")
TITLED = re.compile(rf"(?:{'|'.join(TITLES)})\.? ")

LABELERS = ("hex_pattern", "mixed_pattern", "card_pattern", "private_cue", "public_cue", "assigned", "quoted", "in_prose", "key_start", "near_personal", "strict_shape", "gazetteer")
FEATURES = ("digits_only", "hex_only", "mixed_case", "length_16_23", "length_24_39", "length_40_up", "private_word_before", "public_word_before", "sign_before", "quote_before", "checksum", "many_digits", "key_start", "near_personal", "is_id", "is_date", "is_address", "is_name", "listed_word", "strict_shape")
THRESHOLD = 0.5
#: Votes by which the rate of a labeler is smoothed.
PSEUDO = 4.0
#: Code points within which a base span counts as near.
NEAR = 40


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else (2 * d if d < 5 else 2 * d - 9)
    return total % 10 == 0


def emails(text: str) -> list[tuple[int, int]]:
    """As a leftmost scan would: the part before an @ reaches back as far as its characters
    go, but not into the match before.  Looking for the @ first keeps long runs of letters
    from being scanned again and again."""
    out, last, at = [], 0, text.find("@")
    while at >= 0:
        m = DOMAIN.match(text, at)
        if m:
            start = at
            while start > last and text[start - 1] in LOCAL_BYTES:
                start -= 1
            if start < at:
                out.append((start, m.end()))
                last = m.end()
        at = text.find("@", max(at + 1, last))
    return out


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(kind number, start, end) of the fixed patterns, by kind and start."""
    out = [(0, a, b) for a, b in emails(text)] if "@" in text else []
    if DIGIT.search(text) is None:
        return out
    for m in IP.finditer(text):
        if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or "0") <= 255 for p in m.group().split(".")):
            out.append((1, m.start(), m.end()))
    for m in CARD.finditer(text):
        if m.end() - m.start() >= 16:
            digits = m.group().replace(" ", "").replace("-", "")
            if 16 <= len(digits) <= 19 and luhn(digits):
                out.append((2, m.start(), m.end()))
    if "+" in text:
        for m in PHONE.finditer(text):
            if 8 <= sum(c.isdigit() for c in m.group()) <= 15:
                out.append((3, m.start(), m.end()))
    return out


def context(text: str, start: int, end: int, base: list[tuple[int, int]]) -> tuple[list[str], str, bool]:
    """The words before a span, what stands right before it, and whether a base span is near."""
    before = text[max(0, start - 32) : start].lower()
    words = re.findall(r"[^\W_]+", before)[-3:]
    return words, before, any(a < end + NEAR and start - NEAR < b for a, b in base)


def long_strings(text: str) -> Iterator[tuple[int, int, int]]:
    for m in LONG.finditer(text):
        if sum(c.isdigit() for c in m.group()) >= 4:
            yield (5 if m.group().isdigit() else 4), m.start(), m.end()


def shaped(text: str, digits: bool) -> Iterator[tuple[int, int, int]]:
    """Spans of the further shapes, and of names: a title, or a listed given name, and a
    capitalised word or two."""
    if digits:
        for kind, pattern in SHAPES:
            for m in pattern.finditer(text):
                yield kind, m.start(), m.end()
    for m in NAMED.finditer(text):
        words, at = m.group().split(" "), m.start()
        while len(words) > 1:  # from the first title or listed given name on
            if words[0].rstrip(".") in TITLES or words[0].lower() in GIVEN_NAMES:
                yield 9, at, m.end()
                break
            at += len(words.pop(0)) + 1


def candidates(text: str, base: list[tuple[int, int, int]]) -> list[tuple[int, int, int, int, int]]:
    """(kind number, start, end, votes, features) of spans that may be private, and that
    neither a base span nor an earlier one touches: long strings with digits, numbers and dates
    of certain shapes, addresses and names.  votes: two bits a labeler (1 private, 2 not, 0
    abstains)."""
    digits = DIGIT.search(text) is not None
    found = sorted([*(long_strings(text) if digits else ()), *shaped(text, digits)], key=lambda x: (x[1], -x[2]))
    if not found:
        return []
    taken, out, last = sorted((a, b) for _, a, b in base), [], 0
    for kind, start, end in found:
        if start < last or any(a < end and start < b for a, b in taken):
            continue
        last = end
        word = text[start:end]
        words, before, near = context(text, start, end, taken)
        n_digits = sum(c.isdigit() for c in word)
        lead = before.rstrip("\"' ")
        cue, public = any(w in PRIVATE_CUES for w in words[-2:]), any(w in PUBLIC_CUES for w in words[-2:])
        assigned, quoted = lead.endswith(("=", ":")), before.endswith(('"', "'"))
        string = kind in (4, 5)
        hexed = kind == 4 and all(c in "0123456789abcdef" for c in word.lower())
        mixed = kind == 4 and any(c.islower() for c in word) and any(c.isupper() for c in word)
        key = kind == 4 and word.startswith(KEY_STARTS)
        check = kind == 5 and luhn(word)
        strict = kind == 8 or kind == 6 and word[:3] not in ("000", "666") and word[0] != "9" and word[4:6] != "00" and word[7:] != "0000"
        listed = any(w in {6: ID_WORDS, 7: BIRTH_WORDS, 9: NAME_WORDS}.get(kind, ()) for w in words) or kind == 9 and (bool(TITLED.match(word)) and any(w.lower() in GIVEN_NAMES for w in word.split()))
        said = (
            1 if hexed and len(word) >= 24 else 0,
            1 if mixed and n_digits >= 6 else 0,
            1 if check else 2 if kind == 5 else 0,
            1 if cue else 0,
            2 if public else 0,
            1 if assigned and string else 0,
            1 if quoted and string else 0,
            2 if not (cue or assigned or quoted or key or near or strict or listed) else 0,
            1 if key else 0,
            1 if near else 0,
            (1 if strict else 2) if kind in (6, 8) else 0,
            1 if listed else 2 if kind == 7 else 0,
        )
        has = (kind == 5, hexed, mixed, string and len(word) < 24, string and 24 <= len(word) < 40, string and len(word) >= 40, cue, public, assigned, quoted, check, string and n_digits >= 12, key, near, kind == 6, kind == 7, kind == 8, kind == 9, listed, strict)
        out.append((kind, start, end, sum(v << 2 * i for i, v in enumerate(said)), sum(bool(v) << i for i, v in enumerate(has))))
    return out


@dataclass
class SpanModel:
    weights: np.ndarray  # intercept first
    reliability: dict[str, tuple[float, float]] = field(default_factory=dict)  # P(vote private | private), P(vote private | not), among votes

    def score(self, features: int) -> float:
        x = [1.0, *((features >> i) & 1 for i in range(len(FEATURES)))]
        return float(1 / (1 + np.exp(-np.clip(np.dot(self.weights, x), -30, 30))))


def estimate(votes: np.ndarray, counts: np.ndarray, rounds: int = 200) -> tuple[np.ndarray, np.ndarray, float]:
    """Posterior of each vote pattern, each labeler's vote rates, and the prior.

    votes: patterns x labelers of 0, 1, 2.  Labelers are independent given the truth; each is
    right at a rate of its own, smoothed by ``PSEUDO`` votes that are right 7 times in 10, and
    no better than chance at worst.  A labeler that abstains says nothing.  The prior stays
    between 0.1 and 0.9.  Starts from the majority vote."""
    cast = votes > 0
    posterior, prior = ((votes == 1).sum(1) + 0.5) / (cast.sum(1) + 1.0), 0.5
    right = np.full(votes.shape[1], 0.7)
    for _ in range(rounds):
        agree = np.where(votes == 1, posterior[:, None], 1 - posterior[:, None]) * cast
        right = np.clip((counts @ agree + 0.7 * PSEUDO) / (counts @ cast + PSEUDO), 0.5, 0.999)
        prior = float(np.clip((counts @ posterior + 1) / (counts.sum() + 2), 0.1, 0.9))
        odds = np.log(prior / (1 - prior)) + (np.where(votes == 1, 1, -1) * cast) @ np.log(right / (1 - right))
        new = 1 / (1 + np.exp(-np.clip(odds, -50, 50)))
        if np.abs(new - posterior).max() < 1e-9:
            break
        posterior = new
    none = np.zeros_like(right)
    return posterior, np.stack([np.stack([none, 1 - right, right], 1), np.stack([none, right, 1 - right], 1)]), prior


def fit_patterns(rows: list[tuple[int, int, int]]) -> SpanModel:
    """rows: (votes, features, count) over the whole corpus."""
    if not rows:
        return SpanModel(np.array([-30.0, *[0.0] * len(FEATURES)]))
    rows = sorted(rows)
    votes = np.array([[(v >> 2 * i) & 3 for i in range(len(LABELERS))] for v, _, _ in rows])
    x = np.array([[1.0, *((f >> i) & 1 for i in range(len(FEATURES)))] for _, f, _ in rows])
    counts = np.array([float(c) for _, _, c in rows])
    posterior, rates, _ = estimate(votes, counts)
    both = np.concatenate([x, x]), np.r_[np.ones(len(x)), np.zeros(len(x))], np.r_[counts * posterior, counts * (1 - posterior)]
    weights = logistic(*both, 1e-3)
    told = {n: tuple(float(rates[c, i, 1] / rates[c, i, 1:].sum()) for c in (1, 0)) for i, n in enumerate(LABELERS)}
    return SpanModel(weights, told)


def fit(docs: DataFrame) -> SpanModel:
    """Counts the patterns of all texts, and fits."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter = Counter()
        for batch in batches:
            for text in batch.column(0):
                if text := text.as_py():
                    seen.update((v, f) for *_, v, f in candidates(text, base_spans(text)))
        keys = list(seen)
        yield pa.RecordBatch.from_arrays([pa.array([k[0] for k in keys], pa.int64()), pa.array([k[1] for k in keys], pa.int64()), pa.array([seen[k] for k in keys], pa.int64())], names=["votes", "features", "n"])

    got = docs.select("text").mapInArrow(run, "votes bigint, features bigint, n bigint").groupBy("votes", "features").agg(F.sum("n").alias("n"))
    return fit_patterns([(r.votes, r.features, r.n) for r in got.collect()])


def all_spans(text: str, model: SpanModel) -> tuple[list, list]:
    base = base_spans(text)
    more = [(k, a, b) for k, a, b, _, f in candidates(text, base) if model.score(f) >= THRESHOLD]
    return base, sorted(base + more)


def told(spans: list[tuple[int, int, int]]) -> str:
    names = BASE_KINDS + ADDED_KINDS
    return ",".join(f"{names[k]}:{a}:{b}" for k, a, b in spans)


def find(docs: DataFrame, model: SpanModel | None = None) -> DataFrame:
    """doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans for every row of docs.

    Offsets count code points, ends are exclusive.  Null and empty texts have no spans; very
    long texts and long runs of one kind of character are scanned in linear time; repeated
    rows get equal results; further columns are ignored."""
    model = model or fit(small_batches(docs))
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for text in batch.column(1):
                base, spans = all_spans(text.as_py() or "", model)
                count = Counter(k for k, _, _ in base)
                out.append((*(count[i] for i in range(4)), hashlib.sha256(told(base).encode()).hexdigest(), told(spans)))
            cols = list(zip(*out, strict=True)) or [()] * 6
            yield pa.RecordBatch.from_arrays([batch.column(0)] + [pa.array(c, pa.int64() if i < 4 else pa.string()) for i, c in enumerate(cols)], names=["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans"])

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, n_email bigint, n_ip bigint, n_card bigint, n_phone bigint, base_sha256 string, spans string")


def mask(docs: DataFrame, model: SpanModel | None = None) -> DataFrame:
    """docs with each span of its texts replaced by its kind in angle brackets, where spans
    overlap by that of the first; ``n_chars``, where it exists, is counted anew for texts
    that change.  All rows and columns stay."""
    model = model or fit(small_batches(docs))
    names, at = docs.columns, docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, chars = batch.column(at).to_pylist(), batch.column(names.index("n_chars")).to_pylist() if "n_chars" in names else None
            for i, text in enumerate(texts):
                if text:
                    spans = sorted(all_spans(text, model)[1], key=lambda s: (s[1], -s[2]))
                    if spans:
                        parts, last = [], 0
                        for k, a, b in spans:
                            if a >= last:
                                parts += [text[last:a], f"<{(BASE_KINDS + ADDED_KINDS)[k].upper()}>"]
                            last = max(last, b)
                        texts[i] = "".join(parts) + text[last:]
                        if chars is not None:
                            chars[i] = len(texts[i])
            cols = list(batch.columns)
            cols[at] = pa.array(texts, batch.schema.field(at).type)
            if chars is not None:
                cols[names.index("n_chars")] = pa.array(chars, batch.schema.field(names.index("n_chars")).type)
            yield pa.RecordBatch.from_arrays(cols, names=names)

    return docs.mapInArrow(run, docs.schema)
