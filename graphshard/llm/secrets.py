"""Secret scans by assignment-aware lexing.

Two layers report spans (code points, end exclusive):

* base patterns - ``assign`` (a sensitive word, ``:`` or ``=``, a literal), ``access`` (cloud access key ids) and
  ``hex`` (long lower-case hexadecimal runs);
* ``lexed`` - the text is read as source or configuration: statements ``name = literal`` / ``name: literal`` (also
  ``:=``, ``=>``, ``export``, JSON and YAML keys, XML attributes, ``name: type = literal``, subscripts) become name-literal pairs; a name that
  stands for an earlier literal is replaced by it (constants propagate, also through ``+``, across lines, and adjacent literals); each
  literal gets a score from how sensitive the name is that it ends up in and from its own shape, and scores of ``threshold`` or more are
  reported where the literal stands. Names, blanks, literals and the number of pieces have no limit: a quoted literal ends at its own
  quote, escapes kept, and the inside of a value that is not reported is read for pairs as well. Parts of a concatenation are kept as a
  graph with character counts, so that the work stays in proportion to the text.

Null and empty texts have no spans; every text is read whole. Repeated rows are scanned once each.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections import Counter

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphshard.llm.common import Batches, freed, table

KINDS = ("assign", "access", "hex", "lexed")
RESULT = "doc_id long, n_assign long, n_access long, n_hex long, n_lexed long, base_sha256 string, spans string"
# The base patterns and the least lengths of what they find.
_ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.A | re.I)
_ACCESS = re.compile(r"AKIA[A-Z0-9]+")
_HEX = re.compile(r"[0-9a-f]{24,}")
_ASSIGN_LEAST, _ACCESS_LEAST = 6, 20
#: A text without any of these (lower-cased) can have no ``assign`` match.
_HINTS = ("password", "passwd", "secret", "token", "apikey", "api_key")

THRESHOLD = 0.6
#: Sensitive words in names, and how much each says.
SENSITIVE = {"password": 1.0, "passwd": 1.0, "pwd": 0.9, "passphrase": 1.0, "secret": 1.0, "token": 0.8, "apikey": 1.0, "accesskey": 1.0, "privatekey": 1.0, "credential": 0.9, "credentials": 0.9, "auth": 0.6, "bearer": 0.8, "signature": 0.5, "key": 0.4, "salt": 0.5, "dsn": 0.5, "connectionstring": 0.8, "clientsecret": 1.0}
#: Words that make a name harmless although it holds a sensitive word.
HARMLESS = {"count", "length", "size", "limit", "max", "min", "num", "type", "name", "field", "label", "public", "file", "path", "url", "id", "hint", "policy"}
_PLACEHOLDER = re.compile(r"(?i)^(x+|\*+|\.+|none|null|true|false|changeme|example|your[_-].*|<.*>|\$\{.*\}|%.*%|test|todo|undefined)$")
#: ``run`` is the name with what leads up to it; only whole runs are tried and nothing is given back, so a search is linear.
_STATEMENT = re.compile(r"""(?<![\w$.\-])(?P<run>[\w$.\-]++)\\?["']?(?P<sub>(?:\[[^\[\]\n]*+\])*+)(?:[?!](?=:))?[ \t]*+(?P<op>:=|=>|=(?!=)|:(?![:/]))[ \t]*+""")
_START = re.compile(r"(?<![\w$])[A-Za-z_$]")
_KEY = re.compile(r"""\[[ \t]*+\\?["']([^"'\[\]]++)["'][ \t]*+\]$""")
_TYPE = re.compile(r"""(?P<open>[\[(<])|(?P<close>[\])>])|(?P<inner>,|"[^"\n]*+"|'[^'\n]*+')|(?:'\w++|::|[\w$.&*?|]|[ \t])++""")
_QUOTED_TYPE = re.compile(r"""(?:"[\w$.\[\], |]++"|'[\w$.\[\], |]++')[ \t]*+=(?![=>])[ \t]*+""")
_LITERAL = re.compile(r"""[bBrRuUfF]{0,2}(?:"{3}(?P<a>(?:[^"\\]|\\.|"(?!""))*+)"{3}|'{3}(?P<b>(?:[^'\\]|\\.|'(?!''))*+)'{3}|"(?P<c>(?:[^"\\\n]|\\.)*+)"|'(?P<d>(?:[^'\\\n]|\\.)*+)'|`(?P<e>(?:[^`\\]|\\.)*+)`|(?P<q>["'])(?P<f>(?:(?!(?P=q))[^\n])*+)(?P=q))""", re.S)
_NAME = re.compile(r"[A-Za-z_$][\w$.]*+")
_BARE = re.compile(r"""[^\s"'`,;(){}\[\]<>]++""")
_BARE_LEAST = 6
_PLUS = re.compile(r"""(?:\s|\\\r?\n)*+\+(?:\s|\\\r?\n)*+(?=["'`A-Za-z_$])""")
_NEXT = re.compile(r"""[ \t]*+(?:\\\r?\n[ \t]*+)*+(?=["'`])""")
_NEXT_IN_BRACKETS = re.compile(r"""\s*+(?=["'`])""")
_FRAME = re.compile(r"-----(?:BEGIN|END)[A-Z ]*+-----")
_WORDS = re.compile(r"[A-Z]+(?![a-z])|[A-Z]?[a-z]+|\d+")


def base_spans(text: str) -> list[tuple[int, int, int]]:
    found = []
    folded = text.lower()
    if any(h in folded for h in _HINTS):
        found += [(m.start(), 0, m.end()) for m in _ASSIGN.finditer(text) if m.end(2) - m.start(2) >= _ASSIGN_LEAST]
    if "AKIA" in text:
        found += [(m.start(), 1, m.end()) for m in _ACCESS.finditer(text) if m.end() - m.start() >= _ACCESS_LEAST]
    found += [(m.start(), 2, m.end()) for m in _HEX.finditer(text)]
    return sorted(found)


def name_score(name: str) -> float:
    """How sensitive the last parts of a name are: 0 to 1."""
    parts = [w.lower() for w in _WORDS.findall(name)][-4:]
    joined = {"".join(p) for p in zip(parts, parts[1:], strict=False)} | set(parts)
    best = max((SENSITIVE.get(w, 0.0) for w in joined), default=0.0)
    return best * (0.3 if parts and parts[-1] in HARMLESS else 1.0)


class Part:
    """A literal at ``a`` to ``b``, or the concatenation of ``parts``, with what its score needs."""

    def __init__(self, text: str, a: int = 0, b: int = 0, counts: Counter | None = None):
        self.a, self.b, self.parts, self.n = a, b, (), b - a
        self.counts = Counter(text[a:b]) if counts is None else counts
        self.head, self.last = text[a : min(b, a + 10)], text[b - 1 : b]
        self.spaces = self.counts[" "]
        if self.spaces > 1:  # the frame of a key block is not prose
            self.spaces -= sum(m.count(" ") for m in _FRAME.findall(text, a, b))

    @classmethod
    def joined(cls, parts: list[Part]) -> Part:
        if len(parts) == 1:
            return parts[0]
        new = cls("")
        new.parts = tuple(parts)
        for p in parts:
            new.counts.update(p.counts)
            new.n, new.head, new.last, new.spaces = new.n + p.n, (new.head + p.head)[:10] if new.n < 10 else new.head, p.last, new.spaces + p.spaces
        return new

    def placeholder(self) -> bool:
        if self.n <= 10:
            return bool(_PLACEHOLDER.match(self.head))
        if len(self.counts) <= 2 and "".join(self.counts).lower() in ("x", "xx", "*", "."):
            return True
        ends = self.head[0] == "<" and self.last == ">" or self.head[:2] == "${" and self.last == "}" or self.head[0] == self.last == "%"
        return "\n" not in self.counts and (ends or self.head[:5].lower() in ("your_", "your-"))

    def score(self) -> float:
        """How much it looks like a generated value: entropy, mixed classes, length; 0 for placeholders."""
        n = self.n
        if n < 6 or self.spaces > 1 or self.placeholder():
            return 0.0
        entropy = -sum(c / n * math.log2(c / n) for c in self.counts.values() if c)
        kinds = "".join(k for k, c in self.counts.items() if c)
        classes = sum(bool(re.search(p, kinds)) for p in ("[a-z]", "[A-Z]", r"\d", r"[^\w\s]"))
        return min(1.0, 0.12 * entropy + 0.12 * classes + 0.01 * min(n, 24))


def literal_score(lit: str) -> float:
    return Part(lit, 0, len(lit)).score()


def _after_type(text: str, pos: int) -> int | None:
    """Where the value starts in ``type = value``, or None where no such type stands at ``pos``."""
    if m := _QUOTED_TYPE.match(text, pos):
        return m.end()
    depth, at = 0, pos
    while m := _TYPE.match(text, at):
        if m["inner"] and not depth:
            return None
        depth += bool(m["open"]) - bool(m["close"])
        if depth < 0:
            return None
        at = m.end()
    if at == pos or depth or text[at : at + 1] != "=" or text[at + 1 : at + 2] in ("=", ">"):
        return None
    spaced = text[at - 1] in " \t"
    at += 1
    while text[at : at + 1] in (" ", "\t"):
        at += 1
    return at if spaced or _LITERAL.match(text, at) else None


class _Reader:
    """The pairs of one text."""

    def __init__(self, text: str):
        self.text, self.known = text, {}
        self.bare_end, self.bare_at, self.bare_counts = 0, 0, Counter()

    def bare(self, pos: int) -> Part | None:
        """The unquoted value at ``pos``; the values inside an earlier one end with it, and their counts are what is left of its counts."""
        if pos >= self.bare_end:
            m = _BARE.match(self.text, pos)
            if not m:
                return None
            self.bare_end, self.bare_at, self.bare_counts = m.end(), pos, Counter(m[0])
        else:
            self.bare_counts.subtract(self.text[self.bare_at : pos])
            self.bare_counts, self.bare_at = +self.bare_counts, pos
        return Part(self.text, pos, self.bare_end, Counter(self.bare_counts)) if self.bare_end - pos >= _BARE_LEAST else None

    def value(self, pos: int) -> tuple[list[Part], int]:
        """The literals of the expression at ``pos`` and where it ends."""
        text, parts = self.text, []
        follow = _NEXT
        if text[pos : pos + 1] == "(":
            follow = _NEXT_IN_BRACKETS
            pos = follow.match(text, pos + 1).end() if follow.match(text, pos + 1) else pos
        while True:
            quoted = _LITERAL.match(text, pos)
            if quoted:
                a, b = quoted.span(next(k for k in "abcdef" if quoted[k] is not None))
                if b > a:
                    parts.append(Part(text, a, b))
                pos = quoted.end()
            elif (name := _NAME.match(text, pos)) and (text[name.end() : name.end() + 1] not in tuple("-/+=") or (plus := _PLUS.match(text, name.end())) and (text[plus.end()] in "\"'`" or name[0] in self.known)):
                pos = name.end()
                if name[0] in self.known:
                    parts.append(self.known[name[0]])
                elif not parts and not ((plus := _PLUS.match(text, pos)) and text[plus.end()] in "\"'`"):
                    if len(name[0]) >= _BARE_LEAST:
                        parts.append(Part(text, *name.span()))
                    break
            elif part := self.bare(pos):
                parts.append(part)
                pos = part.b
            else:
                break
            j = _PLUS.match(text, pos) or (follow.match(text, pos) if quoted else None)
            if not j:
                break
            pos = j.end()
        return parts, pos


def lexed_spans(text: str, threshold: float = THRESHOLD) -> list[tuple[int, int, int]]:
    """Literals whose target name and shape score ``threshold`` or more together."""
    if "=" not in text and ":" not in text:
        return []
    reader, hits, at = _Reader(text), [], 0
    while m := _STATEMENT.search(text, at):
        at = pos = m.end()
        start = _START.search(m["run"])
        key = _KEY.search(m["sub"])
        name = m["run"][start.start() :] if start else ""
        name = f"{name}.{key[1]}" if key else name
        if not name:
            continue
        if m["op"] == ":" and (typed := _after_type(text, pos)) is not None:
            pos = typed
        parts, pos = reader.value(pos)
        if not parts:
            continue
        whole = reader.known[name] = Part.joined(parts)
        how = name_score(name)
        if how >= threshold and how * whole.score() ** 0.5 >= threshold:
            hits.append(whole)
            at = max(at, pos)
    found, seen = set(), set()
    while hits:
        part = hits.pop()
        if id(part) not in seen:
            seen.add(id(part))
            hits += part.parts
            if not part.parts:
                found.add((part.a, 3, part.b))
    return sorted(found)


def all_spans(text: str) -> list[tuple[int, int, int]]:
    return sorted([*base_spans(text), *lexed_spans(text)])


def _written(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)


def _scan(batches: Batches) -> Batches:
    for b in batches:
        out = []
        for text in b.column(1):
            text = text.as_py() or ""
            base, more = base_spans(text), lexed_spans(text)
            count = Counter(k for _, k, _ in base)
            out.append((count[0], count[1], count[2], len(more), hashlib.sha256(_written(base).encode()).hexdigest(), _written(sorted([*base, *more]))))
        cols = list(zip(*out, strict=True)) if out else [[]] * 6
        kinds = [pa.int64()] * 4 + [pa.string()] * 2
        yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(c, t) for c, t in zip(cols, kinds, strict=True))], names=["doc_id", "n_assign", "n_access", "n_hex", "n_lexed", "base_sha256", "spans"])


def scan(docs: DataFrame) -> DataFrame:
    """One row per document with its span counts and spans. Row by row: no shuffle, nothing kept."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(freed(_scan), RESULT)


def redacted(text: str, mark: str = "[REDACTED]") -> str:
    """The text with every span (overlapping ones as one) replaced by ``mark``."""
    out, at = [], 0
    for a, _, b in all_spans(text):
        if b <= at:
            continue
        if a >= at:
            out += [text[at:a], mark]
        at = b
    return "".join([*out, text[at:]])


def redact(docs: DataFrame, mark: str = "[REDACTED]") -> DataFrame:
    """The same rows and columns; ``text`` without its secrets, ``n_chars`` (if there is one) counted anew."""
    at = docs.columns.index("text")
    sized = docs.columns.index("n_chars") if "n_chars" in docs.columns else None

    def run(batches: Batches) -> Batches:
        for b in batches:
            cols = list(b.columns)
            texts = [t if t is None else redacted(t, mark) for t in cols[at].to_pylist()]
            cols[at] = pa.array(texts, pa.string())
            if sized is not None:
                old = cols[sized].to_pylist()
                cols[sized] = pa.array([o if t is None else len(t) for t, o in zip(texts, old, strict=True)], b.schema.field(sized).type)
            yield pa.RecordBatch.from_arrays(cols, names=b.schema.names)

    return docs.mapInArrow(freed(run), docs.schema)


def op6_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(table(spark, sf_dir, "documents"))
