"""BPE encoding and decoding by a streaming transducer with bounded lookahead.

A merge list is read as a set of rules in rank order. Whether two neighbouring symbols end in one token depends on what stands to the right only
through chains of rules of falling rank, each of which may take the right edge of the one before. The longest reach of such a chain is the
*sufficient lookahead*: once that many symbols have been read past a token boundary, no later input can move it. The transducer keeps, for each of the
last positions only, the last token of the encoding of the prefix that ends there. A token may follow another exactly if the two stand unmerged when
their joint text is encoded alone, so the last token of each prefix follows from earlier ones by table look-ups. Tokens whose end lies further back than the
lookahead are emitted and forgotten: memory is constant in the length of a word. Every word goes through the transducer; what short words and chunks came
to is remembered within a bound of bytes.

Characters below U+0180 are lower-cased and classed here, where all Unicode versions agree; a chunk with any other character is normalized and split by the library's own
tables, as it may know characters that Python does not.

Null texts count as empty texts; the empty text has no tokens; texts without white space are streamed like any other.
"""

from __future__ import annotations

import codecs
import hashlib
import json
import os
import unicodedata
from collections.abc import Iterable, Iterator
from functools import lru_cache

import ahocorasick
import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame, SparkSession

from traceflow.llm.common import documents, lean, Memo, slices, sole

PAIR_ROOM = 32 << 20
END = "\n"  # is no byte symbol


def byte_alphabet() -> list[str]:
    """The printable stand-in for each byte in byte-level vocabularies: printable Latin-1 bytes stand for themselves, the others follow from 256 on."""
    plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
    out, extra = [], 256
    for b in range(256):
        if b in plain:
            out.append(chr(b))
        else:
            out.append(chr(extra))
            extra += 1
    return out


def piece_pattern(spec: dict) -> regex.Pattern:
    return regex.compile(spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"])


def load_pieces(path: str) -> regex.Pattern:
    """The pattern that cuts normalized chunks into words."""
    with open(path, encoding="utf-8") as f:
        return piece_pattern(json.load(f))


class MergeTable:
    """Vocabulary and merges of a tokenizer file, with what the transducer derives from them."""

    def __init__(self, path: str):
        self.path, self._library = path, None
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.vocab: dict[str, int] = model["vocab"]
        self.suffix: str = model.get("end_of_word_suffix") or ""
        merges = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in model["merges"]]
        self.rank = {m: i for i, m in enumerate(merges)}
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.by_id = {i: t for t, i in self.vocab.items()} | {i: t for t, i in self.special.items()}
        self.special_split = regex.compile("(" + "|".join(map(regex.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        self.joiner = " " if spec.get("decoder") is None else ""
        self.pieces = piece_pattern(spec)
        self.alphabet = byte_alphabet()
        self.back = {c: b for b, c in enumerate(self.alphabet)}
        self.longest = max(len(t.removesuffix(self.suffix) if self.suffix else t) for t in self.vocab)
        self.lookahead = self.sufficient_lookahead(merges)
        self.rules: dict[str, tuple[str, str]] = {}
        for m in merges:
            self.rules.setdefault(m[0] + m[1], m)
        #: whether every token is made after its parts, so that a token's edges follow from the rules alone
        self.orderly = all(self.rank[self.rules[x]] < self.rank[m] for t, m in self.rules.items() for x in m if x in self.rules)
        solid = [t for t in self.vocab if self.merge_all(self.symbols(t)) == [t]]  # other tokens never come out of the merges
        self.tokens = solid
        self.machine = ahocorasick.Automaton()  # all tokens that end at a symbol, the longest first; END stands for the end-of-word mark
        self.end = END if self.suffix else ""
        for i, t in enumerate(solid):
            body = t.removesuffix(self.suffix) + END if self.suffix and t.endswith(self.suffix) else t
            self.machine.add_word(body, (i, len(body)))
        self.machine.make_automaton()
        self.ids = [self.vocab[t] for t in solid]
        self._pair = Memo(PAIR_ROOM)

    @property
    def library(self):
        """The library's normalizer and splitter."""
        if self._library is None:
            os.environ["TOKENIZERS_PARALLELISM"] = "false"
            from tokenizers import Tokenizer

            self._library = Tokenizer.from_file(self.path)
        return self._library

    def sufficient_lookahead(self, merges: list[tuple[str, str]]) -> int:
        """Longest reach to the right, in symbols, of a chain of rules with falling rank, each starting on the right spine of the right operand before."""
        width = lambda t: len(t.removesuffix(self.suffix)) if self.suffix and t.endswith(self.suffix) else len(t)
        made: dict[str, str] = {}  # token -> right operand of the rule that makes it
        best: dict[str, int] = {}  # left operand -> longest reach of the earlier rules that begin with it
        most = 1
        for left, right in merges:
            reach, t = 0, right
            while t is not None:
                reach = max(reach, best.get(t, 0))
                t = made.get(t)
            reach += width(right)
            best[left] = max(best.get(left, 0), reach)
            made.setdefault(left + right, right)
            most = max(most, reach)
        return most + 1  # the symbol that may turn out to be the last of its word

    # -- the two static tests on tokens -------------------------------------------------
    def merge_all(self, symbols: list[str]) -> list[str]:
        """Plain repeated merging of a short list of symbols, for the static tests."""
        symbols, rank, never = list(symbols), self.rank, 1 << 60
        ranks = [rank.get(p, never) for p in zip(symbols, symbols[1:], strict=False)]
        while ranks:
            low = min(ranks)
            if low == never:
                break
            at = ranks.index(low)
            symbols[at : at + 2] = [symbols[at] + symbols[at + 1]]
            del ranks[at]
            if at:
                ranks[at - 1] = rank.get((symbols[at - 1], symbols[at]), never)
            if at < len(ranks):
                ranks[at] = rank.get((symbols[at], symbols[at + 1]), never)
        return symbols

    def symbols(self, token: str) -> list[str]:
        if self.suffix and token.endswith(self.suffix):
            body = token.removesuffix(self.suffix)
            return [*body[:-1], body[-1:] + self.suffix]
        return list(token)

    def spine(self, token: str, side: int) -> list[tuple[str, int]]:
        """The tokens that stand at one edge (0 left, 1 right) of a token while it is merged, first to last, each with the rank of the rule that makes it."""
        out, rules = [], self.rules
        while (rule := rules.get(token)) is not None:
            out.append((token, self.rank[rule]))
            token = rule[side]
        out.append((token, -1))
        return out[::-1]

    def may_follow(self, left: int, right: int) -> bool:
        """Whether two tokens, by their numbers, stand unmerged when their joint text is encoded alone: no rule for the two tokens at the border comes up while both are there.
        Of equal ranks the leftmost goes first."""
        key = left << 20 | right
        if (known := self._pair.get(key)) is None:
            known = self._apart(self.spine(self.tokens[left], 1), self.spine(self.tokens[right], 0)) if self.orderly else self._plain(left, right)
            self._pair.keep(key, known, 110)
        return known

    def _apart(self, left: list[tuple[str, int]], right: list[tuple[str, int]]) -> bool:
        rank, never, i, j = self.rank.get, 1 << 60, 0, 0
        while True:
            up = left[i + 1][1] if i + 1 < len(left) else never
            down = right[j + 1][1] if j + 1 < len(right) else never
            over = rank((left[i][0], right[j][0]))
            if over is not None and over < up and over <= down:
                return False
            if up == never == down:
                return True
            if up <= down:
                i += 1
            else:
                j += 1

    def _plain(self, left: int, right: int) -> bool:
        pair = [self.tokens[left], self.tokens[right]]
        return self.merge_all([*pair[0], *self.symbols(pair[1])]) == pair


class WordTransducer:
    """Encodes one word, given symbol by symbol; feed() returns the numbers of the tokens that have become stable."""

    __slots__ = ("t", "reader", "gone", "start", "token", "most")

    def __init__(self, table: MergeTable):
        self.t = table
        self.reader = None
        self.gone = 0  # symbols in front of the last emitted boundary
        self.start: list[int] = [0]  # for each boundary since: where the last token of the prefix starts
        self.token: list[int] = [-1]  # and its number; that of the first is the token emitted last
        self.most = 2 * table.lookahead + 4 * table.longest

    def _read(self, symbols: str) -> None:
        """Place the last token of each prefix: the longest that may follow the last token before it."""
        t, starts, tokens, gone = self.t, self.start, self.token, self.gone
        pairs, may_follow, top = t._pair.get, t.may_follow, gone + len(tokens) - 1
        if self.reader is None:
            self.reader = t.machine.iter(symbols)
        else:
            self.reader.set(symbols)
        until = top + len(symbols)
        for end, (k, size) in self.reader:
            if end < top:
                continue  # placed already
            begin = end + 1 - size - gone
            if begin < 0:
                continue
            left = tokens[begin]
            if left >= 0:
                fits = pairs(left << 20 | k)
                if fits is None:
                    fits = may_follow(left, k)
                if not fits:
                    continue
            starts.append(begin)
            tokens.append(k)
            top += 1
        if top != until:
            raise ValueError("a symbol is missing from the vocabulary")

    def feed(self, symbols: str) -> list[int]:
        out: list[int] = []
        for at in range(0, len(symbols), 512):
            self._read(symbols[at : at + 512])
            if len(self.token) > self.most:
                out += self._emit(len(self.token) - 1 - self.t.lookahead)
        return out

    def _path(self) -> list[int]:
        """Boundaries on the way to the last one, rising."""
        path, starts, end = [], self.start, len(self.start) - 1
        while end:
            path.append(end)
            end = starts[end]
        return path[::-1]

    def _emit(self, limit: int) -> list[int]:
        stable = [e for e in self._path() if e <= limit]
        if not stable:
            return []
        out, cut = [self.token[e] for e in stable], stable[-1]
        self.gone += cut
        self.start = [max(0, s - cut) for s in self.start[cut:]]
        self.token = self.token[cut:]
        return out

    def finish(self, symbols: str = "") -> list[int]:
        """The last symbols, and the word has ended."""
        if symbols or self.t.end:
            self._read(symbols + self.t.end)
        token = self.token
        return [token[e] for e in self._path()]


class Encoder:
    """Whole texts to token ids; what short words encode to is remembered within `room` bytes."""

    def __init__(self, table: MergeTable, room: int = 24 << 20):
        self.table, self.words = table, Memo(room)
        self.wide = {chr(c): table.alphabet[c] for c in range(256)}

    def word(self, word: str) -> list[int]:
        """Ids of one word, given as byte symbols."""
        if (known := self.words.get(word)) is not None:
            return known
        t = self.table
        machine = WordTransducer(t)
        out = machine.feed(word) if len(word) > 512 else []
        numbers = t.ids
        ids = [numbers[x] for x in [*out, *machine.finish("" if len(word) > 512 else word)]]
        if len(word) <= 64:
            self.words.keep(word, ids, 250 + 8 * len(ids) + len(word))
        return ids

    def split(self, chunk: str) -> list[str]:
        """The words of a chunk without specials, as byte symbols."""
        if chunk.isprintable():
            if chunk.isascii():  # stands for itself
                return self.table.pieces.findall(chunk.lower())
            if max(chunk) < "\u0180":
                return list(map(self.symbols, self.table.pieces.findall(unicodedata.normalize("NFC", chunk).lower())))
        lib = self.table.library
        return [p for p, _ in lib.pre_tokenizer.pre_tokenize_str(lib.normalizer.normalize_str(chunk))]

    def symbols(self, piece: str) -> str:
        return "".join(map(self.wide.__getitem__, piece.encode("utf-8", "surrogatepass").decode("latin-1")))

    def plain(self, chunk: str) -> Iterator[int]:
        for word in self.split(chunk):
            yield from self.word(word)

    def chunk(self, chunk: str) -> list[int]:
        """A text without white space (or any text): specials are cut out of the raw text, the rest is normalized and split."""
        t = self.table
        if t.special_split is None or "<|" not in chunk:
            return list(self.plain(chunk))
        out: list[int] = []
        for part in t.special_split.split(chunk):
            if part in t.special:
                out.append(t.special[part])
            elif part:
                out += self.plain(part)
        return out

    def encode(self, text: str | None) -> list[int]:
        return [i for c in split_text(text or "") for i in self.chunk(c)]


def split_text(text: str) -> list[str]:
    """Chunks between ASCII white space; no token crosses white space, so chunks encode independently. Other white space stays inside a chunk."""
    return [c.decode("utf-8", "surrogatepass") for c in text.encode("utf-8", "surrogatepass").split()]


def chunked(texts: pa.Array) -> tuple[list[int], np.ndarray, list[str]]:
    """For a column of texts (null: empty) where each one's chunks start and end, the chunks as numbers, and the distinct chunks that the numbers stand for."""
    lists = pc.ascii_split_whitespace(pc.fill_null(texts, ""))
    flat = lists.flatten()
    some = np.r_[0, np.cumsum(pc.binary_length(flat).to_numpy(zero_copy_only=False) > 0)]
    coded = flat.filter(pc.not_equal(pc.binary_length(flat), 0)).dictionary_encode()
    return some[lists.offsets.to_numpy()].tolist(), coded.indices.to_numpy(), coded.dictionary.to_pylist()


bytes_of = bytes


class TextDecoder:
    """Ids to text, incrementally: surface forms joined as the tokenizer file says. With bytes=True the forms are mapped back to bytes and fed to
    a UTF-8 state machine that holds back incomplete characters and replaces broken ones."""

    def __init__(self, table: MergeTable, bytes: bool = False):  # noqa: A002
        self.table, self.first, self.raw = table, True, bytes
        self.utf8 = codecs.getincrementaldecoder("utf-8")("replace") if bytes else None

    def feed(self, token_id: int) -> str:
        form = self.table.by_id.get(token_id)
        if form is None:
            return ""
        if self.raw:
            if token_id in self.table.special.values():
                return self.utf8.decode(form.encode())
            ended = bool(self.table.suffix) and form.endswith(self.table.suffix)
            body = form.removesuffix(self.table.suffix) if ended else form
            return self.utf8.decode(bytes_of(self.table.back[c] for c in body) + (b" " if ended else b""))
        out = form if self.first else self.table.joiner + form
        self.first = False
        return out

    def finish(self) -> str:
        return self.utf8.decode(b"", True) if self.raw else ""


def decode(table: MergeTable, ids: Iterable[int], bytes: bool = False) -> str:  # noqa: A002
    machine = TextDecoder(table, bytes)
    return "".join([machine.feed(i) for i in ids]) + machine.finish()


@lru_cache(maxsize=2)
def load_table(path: str) -> MergeTable:
    return MergeTable(path)


def default_path() -> str:
    from traceflow import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


class _Digester:
    """Chunk -> (decimal ids joined by spaces, decoded text). The words and chunks met first are remembered, within bounds of bytes."""

    def __init__(self, path: str, room: int = 64 << 20):
        self.table = MergeTable(path)
        self.encoder = Encoder(self.table, 0)
        self.known, self.words = Memo(room), Memo(room)

    def shown(self, ids: list[int]) -> tuple[str, str]:
        return " ".join(map(str, ids)), decode(self.table, ids)

    def word(self, word: str) -> tuple[str, str]:
        pair = self.shown(self.encoder.word(word))
        if len(word) <= 64:
            self.words.keep(word, pair, 400 + len(word) + len(pair[0]) + len(pair[1]))
        return pair

    def forms(self, chunk: str) -> tuple[str, str]:
        if "<|" in chunk:
            return self.shown(self.encoder.chunk(chunk))
        words = self.words
        pairs = [words.get(p) or self.word(p) for p in self.encoder.split(chunk)]
        if len(pairs) == 1:
            pair, size = pairs[0], 250
        else:
            pair = " ".join([p[0] for p in pairs]), self.table.joiner.join([p[1] for p in pairs])
            size = 400 + len(pair[0]) + len(pair[1])
        if len(chunk) <= 64:
            self.known.keep(chunk, pair, size + len(chunk))
        return pair

    def digest(self, texts: pa.Array) -> list[tuple[int, str, str]]:
        """(number of ids, hash of the ids, hash of the decoded text) of each text."""
        ends, codes, distinct = chunked(texts)
        forms = [a or self.forms(c) for a, c in zip(map(self.known.get, distinct), distinct, strict=True)]
        full = np.array([bool(f[0]) for f in forms], bool)
        ids_of, text_of = [f[0] for f in forms], [f[1] for f in forms]
        rows = []
        for a, z in zip(ends, ends[1:], strict=False):
            own = codes[a:z]
            own = own[full[own]].tolist()
            ids = " ".join([ids_of[c] for c in own])
            out = self.table.joiner.join([text_of[c] for c in own])
            rows.append((ids.count(" ") + 1 if ids else 0, hashlib.sha256(ids.encode()).hexdigest(), hashlib.sha256(out.encode("utf-8", "surrogatepass")).hexdigest()))
        return rows


def load_digester(path: str) -> _Digester:
    """One per Python worker: tasks of this operator that follow each other in a worker share what it remembers."""
    return sole(("digester", path), lambda: _Digester(path))


def encode_documents(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, ids array<int>: every whole text encoded."""
    path = path or default_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = sole(("encoder", path), lambda: Encoder(MergeTable(path)))
        for b in slices(batches):
            ids = [enc.encode(t) for t in b.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(ids, pa.list_(pa.int32()))], ["doc_id", "ids"])

    return docs.select("doc_id", "text").mapInArrow(lean(run), "doc_id long, ids array<int>")


def decode_documents(encoded: DataFrame, path: str | None = None, bytes: bool = False) -> DataFrame:  # noqa: A002
    """doc_id, text from doc_id, ids."""
    path = path or default_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = load_table(path)
        for b in batches:
            out = [decode(table, x or (), bytes) for x in b.column("ids").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(out, pa.string())], ["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(lean(run), "doc_id long, text string")


def round_trip_digests(docs: DataFrame, path: str | None = None) -> DataFrame:
    """Encode and decode every whole text, keeping counts and hashes only: doc_id, n_tokens, ids_sha256, decoded_sha256."""
    path = path or default_path()
    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        digester = load_digester(path)
        for b in slices(batches):
            n, ids, out = zip(*digester.digest(b.column("text")), strict=True)
            yield pa.RecordBatch.from_arrays([b.column("doc_id").cast(pa.int64()), pa.array(n, pa.int64()), pa.array(ids), pa.array(out)], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select("doc_id", "text").mapInArrow(lean(run), schema)


def op7_bpe_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    return round_trip_digests(documents(spark, sf_dir))


def round_trip_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return round_trip_digests(docs)

