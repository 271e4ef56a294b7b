"""Byte-pair encoding as a streaming transducer with bounded lookahead.

A word is read from the left.  How its first bytes are cut can depend on later
bytes only through a chain of merges of falling rank, each reaching at most
one token further; the longest such chain over the merge list is the
lookahead.  Tokens that end at least that far from the end of what was read
are final and are emitted, and the rest is all that is kept, so memory does
not grow with the word.  Short words are cached, in two generations of fixed
size.  Decoding is a state machine over tokens that holds at most an
unfinished character.

Cases: null and empty texts give no tokens; special tokens in a text become
their ids, as in the public library; repeated rows repeat; texts of any length
are read in slices; an empty table gives an empty result; extra columns are
kept by ``encode_documents``.
"""

from __future__ import annotations

import codecs
import hashlib
import json
import unicodedata

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .common import table

SLICE = 1 << 16
LONG_WORD = 256
CACHE = 180_000  # entries of a generation; a worker holds four, some 200 MB in all
ROWS = 256  # documents whose ids are held at once
WORD_END = "</w>"
# Unicode white space, and how the vocabulary cuts a text into words.
SPACES = "\t-\r \x85\xa0  -     　"
WORD_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^" + SPACES + r"\p{L}\p{N}]+"


def byte_letters() -> list[str]:
    """The printable letter that stands for each byte in the vocabulary file."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    letters = {b: chr(b) for b in plain}
    for b in range(256):
        if b not in letters:
            letters[b] = chr(256 + len(letters) - len(plain))
    return [letters[b] for b in range(256)]


def sufficient_lookahead(merges: list[tuple[str, str]]) -> int:
    """Letters to the right of a token's end that can still change it, at most.

    ``reach[x]`` is how far past the end of a token x the outcome can depend on
    what follows, through the merges seen so far that have x on the left.  For
    a merge, the tokens met at its right edge are the ones down the right
    spine of its right part.  In order of rank, one pass computes the longest
    chain.
    """
    right: dict[str, str] = {}
    reach: dict[str, int] = {}
    size = lambda x: len(x.removesuffix(WORD_END))
    most = 0
    for a, b in merges:
        x, blocked = b, reach.get(b, 0)
        while x in right:
            x = right[x]
            blocked = max(blocked, reach.get(x, 0))
        far = size(b) + blocked
        reach[a] = max(reach.get(a, 0), far)
        most = max(most, far)
        right.setdefault(a + b, b)
    return most + max((size(a + b) for a, b in merges), default=1)


class Vocabulary:
    """Ids, merge ranks and special tokens; holds the caches of its worker."""

    def __init__(self, text: str):
        spec = json.loads(text)
        model = spec["model"]
        self.ids: dict[str, int] = model["vocab"]
        merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]]
        self.rank = {m: i for i, m in enumerate(merges)}
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.tokens = {i: t for t, i in [*self.ids.items(), *self.special.items()]}
        self.letters = byte_letters()
        self.lookahead = sufficient_lookahead(merges)
        self.bytes = {c: b for b, c in enumerate(self.letters)}
        self.chunks, self.words = Cache(), Cache()
        self.patterns = None

    def compiled(self):
        if self.patterns is None:
            import regex

            marks = "|".join(map(regex.escape, sorted(self.special, key=len, reverse=True)))
            self.patterns = regex.compile(WORD_PATTERN), regex.compile(f"({marks})") if marks else None
        return self.patterns

    def __getstate__(self):
        return self.__dict__ | {"chunks": Cache(), "words": Cache(), "patterns": None}


def merge_all(parts: list[str], rank: dict) -> list[str]:
    """Merges the pair of least rank, the leftmost first, until none is left."""
    get, none = rank.get, len(rank)
    ranks = [get(pair, none) for pair in zip(parts, parts[1:], strict=False)]
    while ranks:
        best = min(ranks)
        if best == none:
            break
        i = ranks.index(best)
        parts[i : i + 2] = [parts[i] + parts[i + 1]]
        del ranks[i]
        if i:
            ranks[i - 1] = get((parts[i - 1], parts[i]), none)
        if i < len(ranks):
            ranks[i] = get((parts[i], parts[i + 1]), none)
    return parts


class Transducer:
    """Encodes one word that arrives in parts; ``feed`` returns the tokens that are final."""

    def __init__(self, vocab: Vocabulary):
        self.vocab, self.held = vocab, []

    def feed(self, letters: str) -> list[str]:
        self.held.extend(letters)
        look, out = self.vocab.lookahead, []
        if len(self.held) < 2 * look + 2:
            return out
        end, left = len(self.held) - look - 1, 0
        for token in merge_all(list(self.held), self.vocab.rank):
            if left + len(token) > end:
                break
            left += len(token)
            out.append(token)
        self.held = self.held[left:]
        return out

    def finish(self) -> list[str]:
        if not self.held:
            return []
        self.held[-1] += WORD_END
        out, self.held = merge_all(self.held, self.vocab.rank), []
        return out


class Decoder:
    """Turns tokens into text as they come.

    ``style="tokens"`` puts single spaces between the vocabulary's own strings,
    as a tokenizer without a decoder does.  ``style="text"`` maps letters back
    to bytes, ends words with a space, and holds an unfinished character until
    its last byte is there.
    """

    def __init__(self, vocab: Vocabulary, style: str = "tokens"):
        self.vocab, self.style, self.begun = vocab, style, False
        self.bytes = vocab.bytes
        self.utf8 = codecs.getincrementaldecoder("utf-8")("replace")

    def feed(self, token_id: int) -> str:
        token = self.vocab.tokens[token_id]
        if self.style == "tokens":
            gap, self.begun = " " * self.begun, True
            return gap + token
        if token in self.vocab.special:
            return self.utf8.decode(b"", True) + token
        ends = token.endswith(WORD_END)
        got = self.utf8.decode(bytes(self.bytes[c] for c in token.removesuffix(WORD_END)), ends)
        return got + " " * ends

    def finish(self) -> str:
        return "" if self.style == "tokens" else self.utf8.decode(b"", True)


def _word_tokens(word: str, vocab: Vocabulary):
    data, letters = word.encode("utf-8", "replace"), vocab.letters
    if len(data) <= LONG_WORD:
        parts = [letters[b] for b in data]
        parts[-1] += WORD_END
        yield from merge_all(parts, vocab.rank)
        return
    t = Transducer(vocab)
    for at in range(0, len(data), LONG_WORD):
        yield from t.feed("".join(letters[b] for b in data[at : at + LONG_WORD]))
    yield from t.finish()


class Cache:
    """Two generations of a fixed size; what is used moves to the young one."""

    def __init__(self, most: int = CACHE):
        self.most, self.young, self.old = most, {}, {}

    def put(self, key, value):
        if len(self.young) >= self.most:
            self.old, self.young = self.young, {}
        self.young[key] = value


def _written(ids: list[int], vocab: Vocabulary) -> tuple[int, str, str]:
    d = Decoder(vocab)
    return len(ids), " ".join(map(str, ids)), "".join(map(d.feed, ids))


def _cached_word(word: str, vocab: Vocabulary) -> tuple[int, str, str]:
    got = vocab.words.young.get(word) or vocab.words.old.get(word)
    if got is None:
        got = _written([vocab.ids[t] for t in _word_tokens(word, vocab)], vocab)
    if len(word) <= LONG_WORD:
        vocab.words.put(word, got)
    return got


def _cached(chunk: str, vocab: Vocabulary) -> tuple[int, str, str]:
    """Number of ids of a stretch between blanks, the ids as text, and the decoded tokens."""
    got = vocab.chunks.old.get(chunk)
    if got is None:
        words, _ = vocab.compiled()
        plain = chunk if chunk.isascii() else unicodedata.normalize("NFC", chunk).replace("Σ", "σ")
        parts = [_cached_word(w, vocab) for w in words.findall(plain.lower())]
        got = parts[0] if len(parts) == 1 else (sum(p[0] for p in parts), " ".join(p[1] for p in parts), " ".join(p[2] for p in parts))
    if len(chunk) <= LONG_WORD:
        vocab.chunks.put(chunk, got)
    return got


def slices(text: str, most: int = SLICE):
    """Cuts a text at blanks into slices of about ``most`` characters; a longer word stays whole."""
    at = 0
    while len(text) - at > most:
        cut = max(text.rfind(" ", at, at + most), text.rfind("\n", at, at + most))
        if cut <= at:
            found = [x for x in (text.find(" ", at + most), text.find("\n", at + most)) if x >= 0]
            if not found:
                break
            cut = min(found)
        yield text[at:cut]
        at = cut + 1
    yield text[at:]


def encoded(text: str, vocab: Vocabulary):
    """Yields (number, ids as text, decoded tokens) for stretches of a text, in order."""
    _, marks = vocab.compiled()
    for part in marks.split(text) if marks and "<|" in text else (text,):
        if part in vocab.special:
            yield 1, str(vocab.special[part]), part
            continue
        for piece in slices(part):
            young = vocab.chunks.young
            for chunk in piece.replace("\n", " ").split(" "):
                if chunk:
                    got = young.get(chunk)
                    if got is None:
                        got = _cached(chunk, vocab)
                        young = vocab.chunks.young
                    if got[0]:
                        yield got


def digest(text: str | None, vocab: Vocabulary) -> tuple[int, str, str]:
    """Number of tokens, and hashes of the ids and of the decoded tokens."""
    ids, back, n, first = hashlib.sha256(), hashlib.sha256(), 0, True
    a: list[str] = []
    b: list[str] = []
    for k, i, d in encoded(text or "", vocab):
        n += k
        a.append(i)
        b.append(d)
        if len(a) >= 8192:
            ids.update(("" if first else " ").encode() + " ".join(a).encode())
            back.update(("" if first else " ").encode() + " ".join(b).encode())
            a, b, first = [], [], False
    if a:
        ids.update(("" if first else " ").encode() + " ".join(a).encode())
        back.update(("" if first else " ").encode() + " ".join(b).encode())
    return n, ids.hexdigest(), back.hexdigest()


def encode(text: str | None, vocab: Vocabulary) -> list[int]:
    return [int(x) for _, ids, _ in encoded(text or "", vocab) for x in ids.split(" ")]


def decode(ids, vocab: Vocabulary, style: str = "tokens") -> str:
    d = Decoder(vocab, style)
    return "".join(map(d.feed, ids)) + d.finish()


def default_path() -> str:
    from shapematch import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def _shared_vocabulary(spark: SparkSession, path: str | None):
    """The vocabulary has a fixed size, whatever the corpus, and is broadcast."""
    with open(path or default_path(), encoding="utf-8") as f:
        return spark.sparkContext.broadcast(Vocabulary(f.read()))


def digest_documents(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 of every text."""
    vocab = _shared_vocabulary(docs.sparkSession, path)

    def run(batches):
        for batch in batches:
            got = [digest(t.as_py(), vocab.value) for t in batch.column(1)]
            n, ids, back = zip(*got, strict=True) if got else ((), (), ())
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(n, pa.int64()), pa.array(ids, pa.string()), pa.array(back, pa.string())],
                ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"],
            )

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", docs["text"].cast("string")).mapInArrow(
        run, f"doc_id {kind}, n_tokens bigint, ids_sha256 string, decoded_sha256 string"
    )


def _id_array(text: str | None, vocab: Vocabulary) -> np.ndarray:
    return np.fromstring(" ".join(ids for _, ids, _ in encoded(text or "", vocab)), np.int32, sep=" ")


def encode_documents(docs: DataFrame, path: str | None = None, ids: str = "token_ids") -> DataFrame:
    """The rows of ``docs`` with their token ids in a column of that name, which takes the place of one that is there."""
    vocab = _shared_vocabulary(docs.sparkSession, path)
    docs = docs.drop(ids)
    at = docs.columns.index("text")

    def run(batches):
        for batch in batches:
            for begin in range(0, batch.num_rows, ROWS):
                part = batch.slice(begin, ROWS)
                got = [_id_array(t.as_py(), vocab.value) for t in part.column(at)]
                bounds = np.concatenate([[0], np.cumsum([len(x) for x in got])]).astype(np.int32)
                lists = pa.ListArray.from_arrays(pa.array(bounds), pa.array(np.concatenate(got)))
                yield pa.RecordBatch.from_arrays([*part.columns, lists], [*part.schema.names, ids])

    from pyspark.sql import types as T

    return docs.mapInArrow(run, T.StructType([*docs.schema.fields, T.StructField(ids, T.ArrayType(T.IntegerType()))]))


def op8_bpe_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digest_documents(table(spark, sf_dir, "documents"))


QUERIES = {"op8_bpe_round_trip": op8_bpe_round_trip}
