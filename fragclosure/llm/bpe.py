"""BPE encoding and decoding over a distinct-word table.

Words are runs without ASCII white space. No pre-tokeniser pattern, normaliser rule or special token of the
vocabulary files spans white space, so the ids of a text are the ids of its words in order.

1. One pass splits texts into blocks of about ``BLOCK_WORDS`` distinct words. A block keeps, for each document,
   the positions' word numbers, and deals its distinct words to hash buckets.
2. A bucket sees every block's share of its words, so each distinct word of the corpus is encoded once. Shares are
   streamed: a task holds the bucket's distinct words, never all its rows.
3. Ids go back to the blocks, and a co-grouped pass puts them in each position's place.

What is shuffled are blocks of numbers and words, never a row for each occurrence; no word, however frequent, has
more than one row a block. Memory is bounded by a block, a bucket or the longest document.

Decoding joins ids to pieces. ``decode`` does it with rows in Spark; ``digests``, which needs no rows of ids, joins
each batch's distinct ids to the table of pieces and puts the pieces in their places.

Null texts count as empty and have no ids. Repeated rows are encoded each on its own. Rows without a document id
give no row. Other columns are ignored. An empty table gives an empty result. Ids must be integers.
"""

from __future__ import annotations

import functools
import os
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import pack, ranges, shards_for, text_bytes, unpack, written

BLOCK_WORDS = 260_000
BUCKETS, MOST_BUCKETS, BUCKET_BYTES = 256, 1 << 14, 64 << 20  # at least, at most, and the text for each
KNOWN_WORDS = 4_000_000  # distinct words that a task holds before it starts anew
CHUNK = 1000
AT_ONCE = 300_000  # words


def load_tokenizer(path: str):
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(path)
    t.no_truncation()
    t.no_padding()
    return t


class Numbers(dict):
    """Words to their numbers by first use; ``order`` lists them."""

    def __init__(self):
        super().__init__()
        self.order: list[bytes] = []

    def __missing__(self, word: bytes) -> int:
        n = self[word] = len(self.order)
        self.order.append(word)
        return n


def planes(codes: np.ndarray, largest: int) -> bytes:
    """Numbers as one run of bytes for each of their bytes: small numbers then cost little once compressed."""
    n = 1 + (largest.bit_length() - 1) // 8 if largest else 1
    return bytes([n]) + b"".join((codes >> (8 * k)).astype(np.uint8).tobytes() for k in range(n))


def unplaned(raw: bytes) -> np.ndarray:
    parts = np.frombuffer(raw, np.uint8, offset=1).reshape(raw[0], -1)
    return sum(p.astype(np.int64) << (8 * k) for k, p in enumerate(parts))


def _blocks(buckets: int, block_words: int, lower: bool = False, counted: Callable[[int], bool] | None = None):
    """Blocks of documents and their words; with ``counted``, a word's row also tells its uses in such documents."""
    import xxhash
    from pyspark import TaskContext

    names = ["kind", "block", "bucket", "docs", "counts", "body", "dealt"]
    types = [pa.int32(), pa.int64(), pa.int32(), pa.binary(), pa.binary(), pa.binary(), pa.binary()]
    schema = pa.schema(list(zip(names, types, strict=True)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block, words, docs, counts, codes, held = TaskContext.get().partitionId() << 24, Numbers(), [], [], [], 0

        def close():
            all_ = np.concatenate(codes)
            by_use = np.argsort(-np.bincount(all_, minlength=len(words)), kind="stable")  # frequent words get small numbers
            rank = np.empty(len(words), np.int64)
            rank[by_use] = np.arange(len(words))
            w = words.order
            w = [w[i] for i in by_use.tolist()]
            at = (np.fromiter(map(xxhash.xxh3_64_intdigest, w), np.uint64, len(w)) % np.uint64(buckets)).astype(np.int32)
            order = np.argsort(at, kind="stable")
            cuts = np.flatnonzero(np.diff(at[order]))
            uses = None
            if counted:
                own = np.repeat([counted(d) for d in docs], counts)
                uses = np.bincount(rank[all_[own]], minlength=len(w))
            rows = [(0, block, -1, pack(np.array(docs, np.int64)), pack(np.array(counts, np.int64)), pack(planes(rank[all_], len(w))), pack(at))]
            for own in np.split(order, cuts + 1) if len(w) else []:
                rows.append((1, block, int(at[own[0]]), None, None if uses is None else pack(planes(uses[own], int(uses[own].max()))), pack(b"\n".join([w[i] for i in own.tolist()])), None))
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], schema=schema)

        for batch in batches:
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).cast(pa.binary()), strict=True):
                t = text.as_py() or b""
                t = (t.lower() if lower else t).split()  # of bytes: A-Z only
                docs.append(doc)
                counts.append(len(t))
                codes.append(np.fromiter(map(words.__getitem__, t), np.int64, len(t)))
                held += len(t)
                if len(words) >= block_words or held >= 10 * block_words or len(docs) >= block_words:
                    yield close()
                    block, words, docs, counts, codes, held = block + 1, Numbers(), [], [], [], 0
        if docs:
            yield close()

    return run


def encode_words(tokenizer, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Counts of ids for each word and all ids in order. A special token stands between words to tell them apart."""
    special = [a.content for a in tokenizer.get_added_tokens_decoder().values()]
    mark, mark_id = next(((s, tokenizer.token_to_id(s)) for s in special), (None, -1))
    lengths, ids = np.zeros(len(words), np.int64), []
    for at in range(0, len(words), CHUNK):
        texts = [w.decode("utf-8", "replace") for w in words[at : at + CHUNK]]
        if mark is None or any(s in t for t in texts for s in special if s in t):
            own = [tokenizer.encode(t, add_special_tokens=False).ids for t in texts]
            lengths[at : at + len(own)] = list(map(len, own))
            ids += [np.array(x, np.int64) for x in own]
            continue
        got = np.array(tokenizer.encode(mark.join(texts), add_special_tokens=False).ids, np.int64)
        cuts = np.flatnonzero(got == mark_id)
        if len(cuts) != len(texts) - 1:
            raise ValueError("the tokenizer did not keep its special tokens apart")
        lengths[at : at + len(texts)] = np.diff(cuts, prepend=-1, append=len(got)) - 1
        ids.append(got[got != mark_id])
    return lengths, np.concatenate(ids) if ids else np.empty(0, np.int64)


def buckets_for(docs: DataFrame, text: str) -> int:
    return min(MOST_BUCKETS, shards_for(text_bytes(docs, text), BUCKET_BYTES, BUCKETS))


class Encoded:
    """Words met so far with their ids; new ones are encoded once, a share at a time."""

    def __init__(self, tokenizer):
        self.tokenizer, self.words = tokenizer, Numbers()
        self.lengths, self.starts, self.ids, self.held = np.zeros(1024, np.int64), np.zeros(1024, np.int64), np.zeros(4096, np.uint32), 0

    def numbers(self, words: list[bytes]) -> np.ndarray:
        first = len(self.words)
        out = np.fromiter(map(self.words.__getitem__, words), np.int64, len(words))
        if len(self.words) > first:
            lengths, ids = encode_words(self.tokenizer, self.words.order[first:])
            n, m = len(self.words), self.held + len(ids)
            while len(self.lengths) < n:
                self.lengths, self.starts = (np.concatenate((x, np.zeros(len(x), np.int64))) for x in (self.lengths, self.starts))
            while len(self.ids) < m:
                self.ids = np.concatenate((self.ids, np.zeros(len(self.ids), np.uint32)))
            self.lengths[first:n], self.starts[first:n] = lengths, self.held + np.cumsum(lengths) - lengths
            self.ids[self.held : m] = ids
            self.held = m
        return out


@functools.lru_cache(maxsize=2)
def _parsed(tokenizer_json: str):
    """A worker parses a vocabulary once, not once a task."""
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    t = Tokenizer.from_str(tokenizer_json)
    t.no_truncation()
    t.no_padding()
    return t


def _encode_buckets(shared):
    """Streams (bucket, block, body) sorted by bucket; each share's lengths and ids go out before the next comes."""
    schema = pa.schema([("block", pa.int64()), ("bucket", pa.int32()), ("lengths", pa.binary()), ("ids", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = _parsed(shared.value)
        bucket, known = None, None
        for b in batches:
            rows = []
            for own, block, body in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), strict=True):
                if own != bucket or len(known.words) > KNOWN_WORDS:
                    bucket, known = own, Encoded(tokenizer)
                r = known.numbers(unpack(body.as_py()).split(b"\n"))
                lengths = known.lengths[r]
                ids = known.ids[ranges(known.starts[r], lengths)]
                small = np.uint16 if not len(ids) or ids.max() < 65536 else np.uint32
                rows.append((block, bucket, pack(planes(lengths, int(lengths.max(initial=0)))), pack(np.dtype(small).itemsize.to_bytes(1, "little") + ids.astype(small).tobytes())))
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), schema.types, strict=True)], schema=schema)

    return run


SCALE = 2000  # steps of a logarithm: shares keep 0.05 % and reach down to exp(-32)


def shares_packed(x: np.ndarray) -> np.ndarray:
    """Shares from 0 to 1, (2, n), as 16-bit logarithms, low bytes and high bytes apart."""
    with np.errstate(divide="ignore"):
        codes = np.where(x > 0, np.minimum(np.round(-SCALE * np.log(x)), 65534), 65535).astype(np.uint16)
    return codes.reshape(-1).view(np.uint8).reshape(-1, 2).T


def _floats(raw: bytes) -> np.ndarray:
    codes = np.ascontiguousarray(np.frombuffer(raw, np.uint8).reshape(2, -1).T).view(np.uint16).reshape(2, -1)
    return np.where(codes == 65535, 0, np.exp(codes.astype(np.float32) / np.float32(-SCALE))).astype(np.float32)


def place(finish: Callable[..., pa.Table], schema: pa.Schema, enrich: Callable | None = None, whole: Callable | None = None):
    """Put ids in each position's place and call ``finish``; where answers carry ``uses``, with each word's too.

    ``enrich(lengths, starts, ids)`` sees a block's distinct words once, and their ``mix`` where answers carry it; its arrays, some for ids and some for words,
    go to their positions in the same way. With ``whole``, a block's results are passed to it in order, and it makes the
    table.
    """

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        out = []
        for row in left.to_pylist():
            at = unpack(row["dealt"], np.int32)
            order = np.argsort(at, kind="stable")
            bounds = at[order]
            lengths, starts, parts, base = np.zeros(len(at), np.int64), np.zeros(len(at), np.int64), [], 0
            for bucket, own, ids in zip(right.column("bucket").to_pylist(), right.column("lengths"), right.column("ids"), strict=True):
                at_, size, raw = order[slice(*np.searchsorted(bounds, [bucket, bucket + 1]))], unplaned(unpack(own.as_py())), unpack(ids.as_py())
                lengths[at_], starts[at_] = size, base + np.cumsum(size) - size
                parts.append(np.frombuffer(raw[1:], np.uint16 if raw[0] == 2 else np.uint32).astype(np.uint32))
                base += len(parts[-1])
            uses = None
            if "uses" in right.column_names:
                uses = np.zeros(len(at), np.int64)
                for bucket, own in zip(right.column("bucket").to_pylist(), right.column("uses"), strict=True):
                    uses[order[slice(*np.searchsorted(bounds, [bucket, bucket + 1]))]] = unplaned(unpack(own.as_py()))
            pool = np.concatenate(parts) if parts else np.empty(0, np.uint32)
            more = ()
            if "mix" in right.column_names:  # two floats for each id
                own = [_floats(unpack(m.as_py())) for m in right.column("mix")]
                more = (np.concatenate(own, axis=1) if own else np.empty((2, 0), np.float32),)
            of_ids, of_words = enrich(lengths, starts, pool, *more) if enrich else ((), ())
            docs, counts, codes = unpack(row["docs"], np.int64), unpack(row["counts"], np.int64), unplaned(unpack(row["body"]))
            ends = np.concatenate(([0], np.cumsum(counts)))
            first = 0
            while first < len(docs):  # some documents at a time
                last = max(first + 1, int(np.searchsorted(ends, ends[first] + AT_ONCE, side="right")) - 1)
                c = codes[ends[first] : ends[last]]
                own = lengths[c]
                places = ranges(starts[c], own)
                ids = pool[places]
                bounds_ = np.concatenate(([0], np.cumsum(own)))[ends[first : last + 1] - ends[first]]
                more = () if uses is None else (ends[first : last + 1] - ends[first], uses[c])
                if enrich:
                    more += ([v[places] for v in of_ids], [v[c] for v in of_words])
                out.append(finish(docs[first:last], bounds_, ids, *more))
                first = last
        if whole:
            return whole(out)
        return pa.concat_tables(out).cast(schema) if out else schema.empty_table()

    return run


def blocks_table(cols: DataFrame, buckets: int | None = None, block_words: int = BLOCK_WORDS, lower: bool = False, counted=None) -> DataFrame:
    """Blocks (kind 0) and their words by bucket (kind 1) of (id, text) rows, stored so that blocks lie together."""
    fields = "block long, bucket int, docs binary, counts binary, body binary, dealt binary"
    buckets = buckets or buckets_for(cols, "t")
    return written(cols.mapInArrow(_blocks(buckets, block_words, lower, counted), f"kind int, {fields}"), ("kind",), bucketed="block")


_spaced: dict = {}


def _ranks(data: bytes) -> dict[bytes, int]:
    import base64

    return {base64.b64decode(a): int(b) for a, b in map(bytes.split, data.splitlines())}


def spaced_size(path: str) -> int:
    with open(path, "rb") as f:
        return 1 + max(_ranks(f.read()).values())


def begins_word(data: bytes, vocabulary: int) -> np.ndarray:
    """Which ids begin with a space, and so a word; numbers without a piece do too."""
    out = np.ones(vocabulary, bool)
    for piece, i in _ranks(data).items():
        out[i] = piece[:1] == b" "
    return out


def encode_spaced(data: bytes, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Counts of ids for each word and all ids, by a byte-level vocabulary of ranks; words stand after a space."""
    from fragclosure import _tokenizer_assets
    import tiktoken

    if _spaced.get("of") != hash(data):
        _spaced.update(of=hash(data), enc=tiktoken.Encoding("spaced", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=_ranks(data), special_tokens={}))
    own = [_spaced["enc"].encode_ordinary(" " + w.decode("utf-8", "replace")) for w in words]
    lengths = np.fromiter(map(len, own), np.int64, len(own))
    return lengths, np.fromiter((i for x in own for i in x), np.int64, int(lengths.sum()))


def identified(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(d, t) of the rows that have an id."""
    return docs.where(F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias("d"), F.col(text_col).cast("string").alias("t"))


def encode_documents(docs: DataFrame, tokenizer_path: str, finish, schema: str, arrow_schema: pa.Schema, id_col: str = "doc_id", text_col: str = "text", buckets: int | None = None, block_words: int = BLOCK_WORDS) -> DataFrame:
    """Encode every text and apply ``finish(doc ids, bounds, token ids)`` to each block.

    ``bounds[i]:bounds[i+1]`` are the ids of document ``i`` of the block. ``finish`` returns an Arrow table.
    """
    with open(tokenizer_path, encoding="utf-8") as f:
        vocabulary = f.read()
    shared = docs.sparkSession.sparkContext.broadcast(vocabulary)  # of the tokenizer's size
    table = blocks_table(identified(docs, id_col, text_col), buckets, block_words)
    words = table.where("kind = 1").select("bucket", "block", "body").repartition("bucket").sortWithinPartitions("bucket")
    ids = words.mapInArrow(_encode_buckets(shared), "block long, bucket int, lengths binary, ids binary")
    placed = table.where("kind = 0").select("block", "docs", "counts", "body", "dealt").groupBy("block").cogroup(ids.groupBy("block"))
    return placed.applyInArrow(place(finish, arrow_schema), schema)


def encode(docs: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, ids array<int>) for each row: the general form."""
    schema = pa.schema([(id_col, pa.int64()), ("ids", pa.list_(pa.int32()))])

    def finish(d, ends, ids):
        return pa.table({id_col: pa.array(d), "ids": pa.ListArray.from_arrays(pa.array(ends.astype(np.int32)), pa.array(ids.astype(np.int32)))})

    return encode_documents(docs, tokenizer_path, finish, f"`{id_col}` long, ids array<int>", schema, id_col, text_col)


def pieces(spark, tokenizer_path: str) -> DataFrame:
    """(id, piece): the vocabulary with its special tokens; its size is the tokenizer's, whatever the corpus."""
    t = load_tokenizer(tokenizer_path)
    return spark.createDataFrame([(i, w) for w, i in t.get_vocab(with_added_tokens=True).items()], "id int, piece string")


def decode(encoded: DataFrame, tokenizer_path: str, id_col: str = "doc_id", ids_col: str = "ids", joiner: str = " ") -> DataFrame:
    """(id, decoded): ids joined to their pieces and put together in order; no ids or null give an empty text.

    Built for vocabularies without a decoder, whose pieces the library joins with single spaces. Ids outside the
    vocabulary are left out, as the library does. Repeated rows with one id are decoded as one row each.
    """
    vocabulary = pieces(encoded.sparkSession, tokenizer_path)
    rows = encoded.select(F.col(id_col), F.col(ids_col).alias("_ids"), F.monotonically_increasing_id().alias("_row")).select(id_col, "_row", F.posexplode_outer("_ids").alias("_pos", "id"))
    joined = rows.join(F.broadcast(vocabulary), "id", "left")
    text = F.array_join(F.transform(F.array_sort(F.collect_list(F.when(F.col("piece").isNotNull(), F.struct("_pos", "piece")))), lambda x: x["piece"]), joiner)
    return joined.groupBy("_row", id_col).agg(text.alias("decoded")).drop("_row")


def join_pieces(ids: np.ndarray, vocabulary: pa.Table) -> pa.Array:
    """Each id's piece and a space: the distinct ids are joined to ``vocabulary`` (id, piece) once, then dealt out."""
    some, place = np.unique(ids, return_inverse=True)
    joined = pa.table({"id": pa.array(some, pa.int64())}).join(vocabulary, "id", join_type="left outer", use_threads=False).sort_by("id")
    return joined.column("piece").combine_chunks().take(pa.array(place))


def digests(docs: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_tokens, ids_sha256, decoded_sha256) of every text."""
    import hashlib

    t = load_tokenizer(tokenizer_path)
    rows = sorted((i, (w + " ").encode()) for w, i in t.get_vocab(with_added_tokens=True).items())
    shared = docs.sparkSession.sparkContext.broadcast(pa.table({"id": pa.array([i for i, _ in rows], pa.int64()), "piece": pa.array([w for _, w in rows], pa.large_binary())}))
    schema = pa.schema([(id_col, pa.int64()), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())])

    def finish(d, ends, ids):
        first, second = [], []
        spelled = {}
        for s, e in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True):
            own = np.ascontiguousarray(ids[s:e], "<u4")
            first.append(hashlib.sha256(own.tobytes()).hexdigest())
            h = hashlib.sha256()
            for at in range(s, e, 1 << 20):  # a very long text goes in parts
                to = min(e, at + (1 << 20))
                if not spelled or to > spelled["to"]:
                    spelled = {"from": at, "to": max(to, min(len(ids), at + (1 << 20)))}
                    pieces = join_pieces(ids[at : spelled["to"]], shared.value)
                    spelled["bounds"], spelled["bytes"] = np.frombuffer(pieces.buffers()[1], np.int64), memoryview(pieces.buffers()[2])
                a, z = spelled["bounds"][at - spelled["from"]], spelled["bounds"][to - spelled["from"]]
                h.update(spelled["bytes"][a : z - 1 if to == e else z])
            second.append(h.hexdigest())
        return pa.table([pa.array(d), pa.array(np.diff(ends)), pa.array(first), pa.array(second)], schema=schema)

    return encode_documents(docs, tokenizer_path, finish, f"`{id_col}` long, n_tokens long, ids_sha256 string, decoded_sha256 string", schema, id_col, text_col)
