"""Token ids of documents in binary shards with a keyed index.

A shard is one file: a header (JSON, its length before it), the raw ids of its documents (little-endian, two bytes an
id if the vocabulary allows, else four), then the index: ascending document keys, their offsets, and a minimal perfect
hash. The hash is built in levels: a key sits at the first level at which no other key of the level shares its place,
and its slot is the number of occupied places before it. Each slot holds a fingerprint of its key and the entry it leads
to, so a lookup touches a fixed number of places and a foreign key is told by its fingerprint, then by the stored key.

Tasks take ranges of doc_id, and a task closes a shard when it holds SHARD_IDS ids, so memory is bounded and reading the
shards in order gives ascending ids. A task writes under a name of its own and then renames, so a task that runs twice
leaves one file. Files lie in the folder that the cluster shares. A keyed read takes a shard's header and index and then
the ids of the entry alone.

Defined results: a null text is the empty text and has the end id alone; null ids come first; rows that share an id are
stored one after the other, by text, and the key leads to the first of them and their number; an empty table makes no
shards; other columns are not read.
"""

from __future__ import annotations

import functools
import itertools
import json
import os
import re
import struct
import uuid
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow.fs as pafs
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from segseek.llm.common import shared_dir, small_batches, staged, text_of

MAGIC = b"TOKSHARD"
#: Stands for a null id; int64 ids never reach it in practice, and a real one would share its place.
NULL_KEY = -(2**63)
#: Ids of a shard, about, and bytes of text that a task reads, about, so that tasks and files stay few as the corpus grows.
SHARD_IDS = 8_000_000
TASK_BYTES = 2**30
#: Tasks that a small corpus is dealt to, for each core there is; none is given less than LEAST_BYTES of text.
TASKS_A_CORE = 16
LEAST_BYTES = 2**22
#: Pre-tokens that an encoder remembers, at most; when there are more, the half of them met most often stays.
MEMORY = 400_000
#: Characters of texts that are cut into pre-tokens together, about; a longer text is taken alone.
TOGETHER = 400_000


def mixed_bits(x: np.ndarray, seed: int) -> np.ndarray:
    x = x.view(np.uint64) + np.uint64(seed * 0x9E3779B97F4A7C15 % 2**64)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class PerfectHash:
    """Minimal perfect hash of distinct int64 keys, by levels of places; gamma places a key at each level."""

    def __init__(self, levels: list[np.ndarray]) -> None:
        self.levels = levels
        counts = [int(x.sum()) for x in levels]
        self.ranks = [np.cumsum(x) - 1 + before for x, before in zip(levels, [0, *itertools.accumulate(counts)], strict=False)]

    @classmethod
    def build(cls, keys: np.ndarray, gamma: float = 1.5) -> PerfectHash:
        levels, rest = [], np.asarray(keys, np.int64)
        while len(rest):
            n = max(1, int(gamma * len(rest)))
            place = (mixed_bits(rest, len(levels) + 1) % np.uint64(n)).astype(np.int64)
            alone = np.bincount(place, minlength=n) == 1
            levels.append(alone)
            rest = rest[~alone[place]]
        return cls(levels)

    def slots(self, keys: np.ndarray) -> np.ndarray:
        """The slot of each key; -1 for keys that no level has a place for (never for a key that was built in)."""
        keys = np.asarray(keys, np.int64)
        out = np.full(len(keys), -1, np.int64)
        for k, (bits, ranks) in enumerate(zip(self.levels, self.ranks, strict=True)):
            open_ = np.flatnonzero(out < 0)
            place = (mixed_bits(keys[open_], k + 1) % np.uint64(len(bits))).astype(np.int64)
            hit = bits[place]
            out[open_[hit]] = ranks[place[hit]]
        return out


def fingerprint(keys: np.ndarray) -> np.ndarray:
    return (mixed_bits(np.asarray(keys, np.int64), 77) >> np.uint64(32)).astype(np.uint32)


@dataclass
class Shard:
    """A shard in memory. keys ascend and may repeat; ids[offsets[i]:offsets[i+1]] are the ids of entry i."""

    keys: np.ndarray
    offsets: np.ndarray
    ids: np.ndarray

    def dumps(self) -> bytes:
        distinct, first, count = np.unique(self.keys, return_index=True, return_counts=True)
        ph = PerfectHash.build(distinct)
        slot = ph.slots(distinct)
        prints, entry, number = np.zeros(len(slot), np.uint32), np.zeros(len(slot), np.uint32), np.zeros(len(slot), np.uint32)
        prints[slot], entry[slot], number[slot] = fingerprint(distinct), first, count
        head = {"docs": len(self.keys), "ids": len(self.ids), "width": self.ids.dtype.itemsize, "slots": len(slot), "levels": [len(x) for x in ph.levels]}
        head = json.dumps(head).encode()
        parts = [MAGIC, struct.pack("<I", len(head)), head, self.ids.astype(self.ids.dtype.newbyteorder("<")).tobytes(), self.keys.astype("<i8").tobytes(), self.offsets.astype("<u8").tobytes(), prints.astype("<u4").tobytes(), entry.astype("<u4").tobytes(), number.astype("<u4").tobytes()]
        return b"".join([*parts, *(np.packbits(x).tobytes() for x in ph.levels)])

    @classmethod
    def loads(cls, data: bytes) -> Shard:
        if data[:8] != MAGIC:
            raise ValueError("not a token shard")
        (n,) = struct.unpack("<I", data[8:12])
        head, at = json.loads(data[12 : 12 + n]), 12 + n

        def take(kind: str, count: int) -> np.ndarray:
            nonlocal at
            out = np.frombuffer(data, kind, count, at)
            at += out.nbytes
            return out

        ids = take(f"<u{head['width']}", head["ids"])
        shard = cls(take("<i8", head["docs"]), take("<u8", head["docs"] + 1), ids)
        shard.prints, shard.entry, shard.number = (take("<u4", head["slots"]) for _ in range(3))
        shard.hash = PerfectHash([np.unpackbits(take("u1", -(-k // 8)), count=k).astype(bool) for k in head["levels"]])
        return shard

    def find(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(first entry, number of entries) of each key, for a shard that was loaded; number 0: not there."""
        keys = np.asarray(keys, np.int64)
        if not len(self.keys):
            return np.zeros(len(keys), np.int64), np.zeros(len(keys), np.int64)
        slot = self.hash.slots(keys)
        safe = np.maximum(slot, 0)
        entry = self.entry[safe].astype(np.int64)
        there = (slot >= 0) & (self.prints[safe] == fingerprint(keys)) & (self.keys[entry] == keys)
        return np.where(there, entry, 0), np.where(there, self.number[safe], 0).astype(np.int64)

    def get(self, key: int) -> list[np.ndarray]:
        """The ids of every entry of a key."""
        (entry,), (number,) = self.find(np.array([key]))
        return [self.ids[int(self.offsets[i]) : int(self.offsets[i + 1])] for i in range(entry, entry + number)]


def kinds() -> np.ndarray:
    """The kind of each character below 0x250: 0 letter, 1 digit, 2 other, 3 white space."""
    patterns = [re.compile(x) for x in (r"[^\W\d_]", r"[0-9]", r"[^\s\w]|_", r"\s")]
    return np.array([next((k for k, x in enumerate(patterns) if x.match(chr(c))), 2) for c in range(0x250)], np.uint8)


class Encoder:
    """Ids of whole texts as the tokenizers library gives them.

    The vocabulary's pre-tokens are encoded on their own, so a text's ids are those of its pre-tokens, one after the
    other. Texts are cut into pre-tokens by kinds of characters, a batch at a time, and pre-tokens are looked up by a
    hash of 64 bits in a table of those met before; then all their characters are compared, and a text with another
    pre-token of the same hash goes to the library whole. Each new pre-token is given to the library once: those that
    start with a blank are set side by side, a thousand at a time, and the bytes that each id stands for tell which ids
    are whose. Texts with characters beyond PLAIN go to the library whole.
    """

    #: Without the fractions and superscripts of Latin-1, which are numbers but no digits.
    PLAIN = re.compile(r"[\x09\x0a\x0d\x20-\x7e\xa0-\xb1\xb4-\xb8\xba\xbb\xbf-\u024f]++")
    KINDS = kinds()
    #: The vocabulary's contractions: what follows an apostrophe and stays with it.
    TAILS = ("s", "t", "m", "d", "re", "ve", "ll")
    #: Base of the hash, odd, and its inverse modulo 2**64.
    BASE = 0x9E3779B97F4A7C15
    INVERSE = pow(BASE, -1, 2**64)

    def __init__(self, path: str) -> None:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # one task, one core
        from tokenizers import Tokenizer

        self.model = Tokenizer.from_file(path)
        #: Texts that hold one of these go to the library whole: it knows how they take the characters around them.
        added = [t.content for t in self.model.get_added_tokens_decoder().values()]
        self.added = re.compile("|".join(map(re.escape, sorted(added, key=len, reverse=True))) or r"(?!)")
        self.size = self.model.get_vocab_size()
        self.kind = np.uint16 if self.size <= 2**16 else np.uint32
        self.bytes = np.array([len(self.model.id_to_token(i) or "") for i in range(self.size)])  # a character a byte
        self.mixed = mixed_bits(np.arange(0x250), 5)
        self.powers = np.ones((2, 0), np.uint64)
        self.forget()

    def forget(self) -> None:
        self.ids, self.chars, self.hashes = np.empty(0, self.kind), np.empty(0, np.uint16), np.empty(0, np.uint64)
        self.starts, self.counts, self.uses, self.begins, self.lengths = np.empty((5, 0), np.int64)
        self.table = np.full(2**21, -1, np.int32)

    def trim(self) -> None:
        """Keep the pre-tokens met more than once, at most half of MEMORY: those met most often; uses before this call count half later."""
        stay = np.flatnonzero(self.uses > 1)
        if len(stay) > MEMORY // 2:
            stay = np.sort(stay[np.argpartition(-self.uses[stay], MEMORY // 2)[: MEMORY // 2]])
        self.ids, self.chars = self.ids[stretches(self.starts[stay], self.counts[stay])], self.chars[stretches(self.begins[stay], self.lengths[stay])]
        self.hashes, self.uses, self.counts, self.lengths = self.hashes[stay], self.uses[stay] // 2, self.counts[stay], self.lengths[stay]
        self.starts, self.begins = np.cumsum(self.counts) - self.counts, np.cumsum(self.lengths) - self.lengths
        self.table = np.full(2**21, -1, np.int32)
        self.enter(np.arange(len(stay)))

    def find(self, hashes: np.ndarray) -> np.ndarray:
        """The place of each hash, -1 if it is new."""
        mask = len(self.table) - 1
        at = (hashes & np.uint64(mask)).astype(np.int64)
        out = self.table[at].astype(np.int64)
        open_ = np.flatnonzero(out >= 0)
        open_ = open_[self.hashes[out[open_]] != hashes[open_]]
        while len(open_):
            at[open_] = (at[open_] + 1) & mask
            out[open_] = self.table[at[open_]]
            open_ = open_[out[open_] >= 0]
            open_ = open_[self.hashes[out[open_]] != hashes[open_]]
        return out

    def enter(self, places: np.ndarray) -> None:
        """Note in the table where the (distinct) hashes of these places lie."""
        if 2 * len(self.hashes) > len(self.table):
            self.table = np.full(4 * len(self.table), -1, np.int32)
            places = np.arange(len(self.hashes))
        mask = len(self.table) - 1
        at = (self.hashes[places] & np.uint64(mask)).astype(np.int64)
        while len(places):
            free = self.table[at] < 0
            self.table[at[free]] = places[free]
            left = self.table[at] != places
            places, at = places[left], (at[left] + 1) & mask

    def cuts(self, chars: np.ndarray, firsts: np.ndarray) -> np.ndarray:
        """Where the pre-tokens of joined texts begin; each text begins at one of firsts.

        A pre-token is a run of one kind with the blank before it; of white space before another kind the last character
        stands apart; an apostrophe that is no more than that and has no blank before it takes the tail of a contraction.
        """
        kind, fresh = self.KINDS[chars], np.zeros(len(chars), bool)
        fresh[firsts] = True
        begins = fresh.copy()
        begins[1:] |= kind[1:] != kind[:-1]
        white = kind == 3
        after_white = np.flatnonzero(white[:-1] & ~white[1:] & ~fresh[1:])
        begins[after_white] = True
        begins[after_white[chars[after_white] == 0x20] + 1] = False
        marks = np.flatnonzero((chars[:-1] == 0x27) & begins[:-1] & (kind[1:] == 0) & ~fresh[1:])
        ends = np.append(firsts[1:], len(chars))[np.searchsorted(firsts, marks, "right") - 1]
        for tail in self.TAILS:
            here = marks[marks + len(tail) < ends]
            for k, c in enumerate(tail, 1):
                here = here[chars[here + k] == ord(c)]
            begins[here + 1] = False
            after = here + 1 + len(tail)
            begins[after[after < len(chars)]] = True
        return np.flatnonzero(begins)

    def hashed(self, chars: np.ndarray, at: np.ndarray) -> np.ndarray:
        if self.powers.shape[1] < len(chars):
            steps = np.full((2, len(chars)), [[self.BASE], [self.INVERSE]], np.uint64)
            steps[:, 0] = 1
            self.powers = np.cumprod(steps, axis=1, dtype=np.uint64)
        sums = np.add.reduceat(self.mixed[chars] * self.powers[0, : len(chars)], at)
        return mixed_bits(sums * self.powers[1, at], 9)

    def learn(self, words: list[str], hashes: np.ndarray) -> None:
        """Take the ids of pre-tokens that were met for the first time."""
        joins = np.array([w[0] == " " and not w.isspace() for w in words])
        order = np.argsort(~joins, kind="stable")  # places in `words` of those set side by side, then of the others
        words = [words[i] for i in order]
        n = int(joins.sum())
        groups = [words[i : min(i + 1000, n)] for i in range(0, n, 1000)]
        lengths = np.fromiter(map(len, words), np.int64, len(words))
        made = self.model.encode_batch_fast(["".join(g) for g in groups] + words[n:], add_special_tokens=False)
        ids, counts = [self.ids], []
        for g, e in zip(groups, made[: len(groups)], strict=True):
            ids.append(np.array(e.ids, self.kind))
            chars = np.frombuffer("".join(g).encode("utf-16-le"), np.uint16)
            done = np.cumsum([len(w) for w in g]) - 1
            ends, last = np.cumsum(self.bytes[ids[-1]]), np.cumsum(1 + (chars > 0x7F))[done]
            upto = np.searchsorted(ends, last)
            if upto[-1] != len(ends) - 1 or (ends[upto] != last).any():
                raise ValueError("an id crosses the bounds of pre-tokens")
            counts.append(np.diff(upto, prepend=-1))
        for e in made[len(groups) :]:
            ids.append(np.array(e.ids, self.kind))
        counts = np.concatenate([*counts, np.array([len(e.ids) for e in made[len(groups) :]], np.int64)])
        before = len(self.hashes)
        self.starts = np.concatenate([self.starts, len(self.ids) + np.cumsum(counts) - counts])
        self.begins = np.concatenate([self.begins, len(self.chars) + np.cumsum(lengths) - lengths])
        self.ids, self.counts, self.lengths = np.concatenate(ids), np.concatenate([self.counts, counts]), np.concatenate([self.lengths, lengths])
        self.chars = np.concatenate([self.chars, np.frombuffer("".join(words).encode("utf-16-le"), np.uint16)])
        self.hashes, self.uses = np.concatenate([self.hashes, hashes[order]]), np.concatenate([self.uses, np.zeros(len(words), np.int64)])
        self.enter(np.arange(before, len(self.hashes)))

    def joined(self, texts: list[str]) -> list[np.ndarray | None]:
        """The ids of PLAIN texts; None for a text with a pre-token whose hash another one has."""
        if len(self.hashes) > MEMORY:
            self.trim()
        text = "".join(texts)
        chars = np.frombuffer(text.encode("utf-16-le"), np.uint16)
        firsts = np.cumsum([0, *map(len, texts)])[:-1]
        at = self.cuts(chars, firsts)
        lengths, hashes = np.diff(at, append=len(chars)), self.hashed(chars, at)
        places = self.find(hashes)
        fresh = np.flatnonzero(places < 0)
        if len(fresh):
            found, which = np.unique(hashes[fresh], return_index=True)
            a = at[fresh[which]]
            self.learn([text[i:j] for i, j in zip(a.tolist(), (a + lengths[fresh[which]]).tolist(), strict=True)], found)
            places[fresh] = self.find(hashes[fresh])
        self.uses += np.bincount(places, minlength=len(self.uses))
        same = self.lengths[places] == lengths
        if same.all():
            met = self.chars[stretches(self.begins[places], lengths)] == chars
            same = met if met.all() else np.logical_and.reduceat(met, at)
        elif same.any():
            a, n = self.begins[places[same]], lengths[same]
            same[same] = np.logical_and.reduceat(self.chars[stretches(a, n)] == chars[stretches(at[same], n)], np.cumsum(n) - n)
        per_text = np.diff(np.searchsorted(at, firsts), append=len(at))
        ends = np.cumsum(np.add.reduceat(self.counts[places], np.cumsum(per_text) - per_text))
        out = np.split(self.ids[stretches(self.starts[places], self.counts[places])], ends[:-1])
        if same.all():
            return out
        bad = set(np.repeat(np.arange(len(texts)), per_text)[~same].tolist())
        return [None if i in bad else x for i, x in enumerate(out)]

    def encode(self, texts: list[str]) -> list[np.ndarray]:
        out: list[np.ndarray | None] = [None] * len(texts)
        plain = [i for i, t in enumerate(texts) if self.PLAIN.fullmatch(t) and not self.added.search(t)]
        upto = np.cumsum([len(texts[i]) for i in plain], dtype=np.int64) // TOGETHER
        for _, part in itertools.groupby(range(len(plain)), upto.__getitem__):
            part = [plain[k] for k in part]
            for i, ids in zip(part, self.joined([texts[i] for i in part]), strict=True):
                out[i] = ids
        for i, ids in enumerate(out):
            if ids is None:
                out[i] = np.array(self.model.encode(texts[i], add_special_tokens=False).ids, self.kind)
        return out


def stretches(starts: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """starts[0], starts[0] + 1, ..., counts[0] of them, then those of starts[1], and so on."""
    total = int(counts.sum())
    return np.repeat(starts - np.cumsum(counts) + counts, counts) + np.arange(total)


@functools.cache
def encoder_of(path: str) -> Encoder:
    """One encoder a worker process, so that a task starts with what the tasks before it in the same worker met."""
    return Encoder(path)


def write(docs: DataFrame, tokenizer: str, end_id: int = 2, folder: str | None = None, shard_ids: int = SHARD_IDS) -> DataFrame:
    """Write the shards of docs (doc_id, text); gives the manifest (shard, path, n_docs, n_ids, first_id, last_id), staged."""
    folder = folder or f"{shared_dir(docs.sparkSession)}/tokens-{uuid.uuid4().hex}"
    rows = small_batches(docs).select(F.col("doc_id").cast("long"), text_of().alias("text"))
    size = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    spread = min(TASKS_A_CORE * docs.sparkSession.sparkContext.defaultParallelism, size // LEAST_BYTES)
    dealt = rows.repartitionByRange(max(1, spread, -(-size // TASK_BYTES)), F.col("doc_id").asc_nulls_first())
    ordered = dealt.sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "text")

    def shards(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        encoder = encoder_of(tokenizer)
        kind = np.uint16 if max(encoder.size, end_id + 1) <= 2**16 else np.uint32
        end, task = np.array([end_id], kind), TaskContext.get().partitionId()
        keys, lengths, parts, held, done = [], [], [], 0, 0

        def closed() -> pd.DataFrame:
            offsets = np.concatenate([[0], np.cumsum(lengths)]).astype(np.uint64)
            made = Shard(np.array(keys, np.int64), offsets, np.concatenate(parts).astype(kind, copy=False))
            number = task * 10**6 + done
            fs, path = pafs.FileSystem.from_uri(f"{folder}/{number:015d}.tok")
            fs.create_dir(path.rsplit("/", 1)[0], recursive=True)
            trial = f"{path}.{uuid.uuid4().hex}"
            with fs.open_output_stream(trial) as f:
                f.write(made.dumps())
            fs.move(trial, path)
            return pd.DataFrame([{
                "shard": number, "path": f"{folder}/{number:015d}.tok", "n_docs": len(made.keys), "n_ids": len(made.ids), "first_id": int(made.keys[0]), "last_id": int(made.keys[-1]),
            }])

        for pdf in batches:
            ids_of = pdf["doc_id"].astype("Int64").fillna(NULL_KEY).to_numpy(np.int64).tolist()
            for key, ids in zip(ids_of, encoder.encode(pdf["text"].tolist()), strict=True):
                if held and held + len(ids) >= shard_ids:
                    yield closed()
                    keys, lengths, parts, held, done = [], [], [], 0, done + 1
                keys.append(key)
                lengths.append(len(ids) + 1)
                parts += ids, end
                held += len(ids) + 1
        if held:
            yield closed()

    return staged(ordered.mapInPandas(shards, "shard long, path string, n_docs long, n_ids long, first_id long, last_id long"), "manifest")


def load(path: str) -> Shard:
    fs, local = pafs.FileSystem.from_uri(path)
    with fs.open_input_stream(local) as f:
        return Shard.loads(f.read())


class Opened:
    """A shard's file with its index read, for keyed reads of ranges of ids."""

    def __init__(self, path: str) -> None:
        fs, local = pafs.FileSystem.from_uri(path)
        self.file = fs.open_input_file(local)
        start = self.file.read_at(12, 0)
        if start[:8] != MAGIC:
            raise ValueError("not a token shard")
        (n,) = struct.unpack("<I", start[8:])
        head = self.file.read_at(n, 12)
        self.width, count = json.loads(head)["width"], json.loads(head)["ids"]
        self.at = 12 + n
        after = self.at + count * self.width
        bare = json.dumps(json.loads(head) | {"ids": 0}).encode()
        self.index = Shard.loads(MAGIC + struct.pack("<I", len(bare)) + bare + self.file.read_at(self.file.size() - after, after))

    def get(self, key: int) -> list[np.ndarray]:
        """The ids of every entry of a key, a read of bytes each."""
        (entry,), (number,) = self.index.find(np.array([key]))
        bounds = self.index.offsets[entry : entry + number + 1].astype(np.int64).tolist() if number else []
        return [np.frombuffer(self.file.read_at((b - a) * self.width, self.at + a * self.width), f"<u{self.width}") for a, b in itertools.pairwise(bounds)]


def read(manifest: DataFrame) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32, keyed) of every stored document, read back from the files through its key.

    start counts the ids of all documents before it; keyed says whether the key's lookup leads to the entry's place.
    """
    w = Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)  # a narrow row for each shard
    based = manifest.withColumn("base", F.coalesce(F.sum("n_ids").over(w), F.lit(0)))
    based = based.select("path", "base").repartition(max(1, manifest.sparkSession.sparkContext.defaultParallelism * 2), "path")

    def entries(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            for path, base in zip(pdf["path"], pdf["base"], strict=True):
                s = load(path)
                at = s.offsets.astype(np.int64)
                entry, number = s.find(s.keys)
                i = np.arange(len(s.keys))
                place = entry + i - np.searchsorted(s.keys, s.keys)  # where the key's lookup leads to, for rows that share it one after the other
                crc = [zlib.crc32(s.ids[a:b].astype("<u4").tobytes()) for a, b in zip(at[place].tolist(), at[place + 1].tolist(), strict=True)]
                keys = pd.Series(s.keys).astype("Int64")
                yield pd.DataFrame({
                    "doc_id": keys.mask(s.keys == NULL_KEY), "start": base + at[place], "n_tokens": at[place + 1] - at[place],
                    "ids_crc32": np.array(crc, np.int64), "keyed": (number > 0) & (place == i),
                })

    return based.mapInPandas(entries, "doc_id long, start long, n_tokens long, ids_crc32 long, keyed boolean")


def lookup(manifest: DataFrame, keys: DataFrame) -> DataFrame:
    """(doc_id, ids) of every stored entry of the keys (doc_id): each key is sent to the shards that may hold it."""
    wanted = keys.select(F.coalesce(F.col("doc_id"), F.lit(NULL_KEY)).cast("long").alias("k")).distinct()
    held = wanted.join(manifest.select("path", "first_id", "last_id"), F.col("k").between(F.col("first_id"), F.col("last_id")))
    held = held.repartition("path").sortWithinPartitions("path")

    def fetch(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        last, s = None, None
        for pdf in batches:
            for path, k in zip(pdf["path"], pdf["k"], strict=True):
                if path != last:
                    last, s = path, Opened(path)
                found = s.get(k)
                yield pd.DataFrame({"doc_id": pd.array([None if k == NULL_KEY else k] * len(found), "Int64"), "ids": pd.Series([x.astype(np.int64) for x in found], dtype=object)})

    return held.mapInPandas(fetch, "doc_id long, ids array<long>")
