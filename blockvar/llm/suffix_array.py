"""Removal of repeated byte strings by a distributed, anchored suffix array.

A byte goes if a string of ``length`` bytes that covers it also starts in a document with a smaller id. Every string of
that length holds one *anchor*: the gram of ``GRAM`` bytes in it whose hash is least (leftmost on ties), which depends
on the string alone. Equal strings therefore have equal anchors at equal places, and the work splits by anchor:

1. Each task sends the hash of every anchor once, with the home (a hash bucket of documents) it was seen in. Anchors
   that one home alone holds, in one document, cannot belong to a repeat and go no further.
2. Homes find the anchors that are left, drop those whose whole context repeats inside the home (the smaller document
   in the home already decides them), and send the contexts on. The suffix of a string starts at its anchor and goes on
   with what precedes it; suffixes are range-partitioned between splitters that were sampled from the documents. A
   splitter is a whole suffix with a document, so a frequent gram, and even one frequent string, is spread over many
   buckets. A context goes to every bucket that one of its strings belongs to; mostly that is one.
3. Each bucket sorts its suffixes by multikey quicksort (eight bytes to a key) and compares neighbours: in a run of equal
   strings all but those of the least document are repeats. Runs that reach a bucket's lower end stay open: they are
   repeats if an earlier bucket ends with the same string, which the buckets' ends, a flag for each, tell the homes.
4. Homes merge the spans of their documents and cut them out.

A passage that millions of documents share reaches the buckets once per home, not once per document. Nothing is collected
but the sample of suffixes.

Defined cases: a null text is empty; texts shorter than ``length`` lose nothing; a null id counts as smaller than any
other; rows with equal ids never remove each other's bytes; an empty table gives an empty result; other columns are
returned unchanged by ``remove_repeats`` and may have any names.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from blockvar.llm.common import free_column, freeing, give_back, join_bytes, mix64, partitions

LENGTH, GRAM = 50, 24
MULTIPLIER = 0x9E3779B97F4A7C15
NO_ID = -(2**63)
#: Bytes of text whose anchors are sorted together before they are sent; bytes worked on at once; documents sampled for
#: splitters, and suffixes of each.
FLUSH_BYTES, STEP_BYTES, SAMPLE_DOCS, SAMPLE_EACH = 16 << 20, 1 << 20, 2000, 24
#: Rows that a quicksort no longer parts; contexts whose strings are written out at a time.
LEAF, SLICE = 4096, 4000
SEEDS = pa.schema([("bucket", pa.int32()), ("solo", pa.binary()), ("solo_home", pa.binary()), ("many", pa.binary()), ("own", pa.binary()), ("own_home", pa.binary())])
LIVE = pa.schema([("home", pa.int32()), ("live", pa.binary())])
CONTEXTS = pa.schema([("bucket", pa.int32()), ("home", pa.int32()), ("meta", pa.binary()), ("context", pa.binary()), ("spans", pa.binary())])
SPANS = pa.schema([("home", pa.int32()), ("spans", pa.binary()), ("bucket", pa.int32()), ("open", pa.binary()), ("goes_on", pa.bool_())])
#: A context's row, document, first string in its document, bytes before the anchor, strings, and how far it goes on
#: repeating itself without a gap; a span of a row.
META = np.dtype([("row", "<u4"), ("doc", "<i8"), ("first", "<u4"), ("before", "u1"), ("count", "u1"), ("extra", "<u4")])
SPAN = np.dtype([("row", "<u4"), ("start", "<u4"), ("end", "<u4")])


#: What is returned of the bytes that stay: the bytes, a text without characters that a cut broke, or a digest.
KEPT = {"bytes": ("kept", "binary"), "text": ("kept", "string"), "digest": ("kept_sha256", "string")}


def ddl(schema: pa.Schema) -> str:
    return ", ".join(f"`{f.name}` {'int' if pa.types.is_int32(f.type) else 'boolean' if pa.types.is_boolean(f.type) else 'binary'}" for f in schema)


def gram_hashes(data: np.ndarray, width: int) -> np.ndarray:
    """A 64-bit hash of the ``width`` bytes from every position; by doubling, so a few passes serve any width."""
    h, power, size = data.astype(np.uint64) + np.uint64(1), np.uint64(MULTIPLIER), 1
    out, have = None, 0
    with np.errstate(over="ignore"):
        while True:
            if width & size:
                out = h if out is None else _append(out, have, h, power)
                have += size
            if 2 * size > width:
                return mix64(out)
            h = h[:-size] * power + h[size:]
            power, size = power * power, 2 * size


def _append(left: np.ndarray, have: int, right: np.ndarray, power: np.uint64) -> np.ndarray:
    """Hashes of longer strings from those of their first ``have`` bytes and of the rest; ``power`` is the multiplier to the rest's length."""
    n = len(right) - have
    return left[:n] * power + right[have : have + n]


def sliding_least(keys: np.ndarray, width: int) -> np.ndarray:
    size = 1
    while 2 * size <= width:
        keys = np.minimum(keys[:-size], keys[size:])
        size *= 2
    return np.minimum(keys[: len(keys) - (width - size)], keys[width - size :]) if width > size else keys


def anchors(raw: list[bytes], length: int = LENGTH, gram: int = GRAM) -> tuple[np.ndarray, ...]:
    """For every anchor of the texts: its text, its hash, its position in the joined bytes, and the first and last string that chose it; and the joined bytes."""
    data, starts, lens = join_bytes(raw)
    none = np.zeros(0, np.int64)
    if len(data) < length:
        return none, none.astype(np.uint64), none, none, none, data
    h = gram_hashes(data, gram)
    keys = (h & np.uint64(0xFFFFFFFF00000000)) | np.arange(len(h), dtype=np.uint64)
    at = (sliding_least(keys, length - gram + 1) & np.uint64(0xFFFFFFFF)).astype(np.int64)
    ok = np.zeros(len(data), bool)
    for s, n in zip(starts, lens, strict=True):
        if n >= length:
            ok[s : s + n - length + 1] = True
    begin = np.flatnonzero(ok[: len(at)])
    if not len(begin):
        return none, none.astype(np.uint64), none, none, none, data
    place = at[begin]
    cut = np.flatnonzero(np.r_[True, place[1:] != place[:-1]])
    last = np.r_[cut[1:], len(begin)] - 1
    where = place[cut]
    # least hashes are small, so they are mixed again before they deal anchors to buckets
    return np.searchsorted(starts, where, side="right") - 1, mix64(h[where] ^ np.uint64(MULTIPLIER)), where, begin[cut], begin[last], data


def runs(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where the runs of equal neighbours start and end."""
    cut = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]]) if len(keys) else np.zeros(0, np.int64)
    return cut, np.r_[cut[1:], len(keys)][: len(cut)]


def pack48(h: np.ndarray) -> np.ndarray:
    """The upper 48 bits of each hash, six bytes each. A chance agreement costs work, never a wrong result."""
    return h.astype(">u8").view(np.uint8).reshape(-1, 8)[:, :6]


def unpack48(raw: bytes) -> np.ndarray:
    out = np.zeros((len(raw) // 6, 8), np.uint8)
    out[:, :6] = np.frombuffer(raw, np.uint8).reshape(-1, 6)
    return out.view(">u8").ravel().astype(np.uint64)


def column_bytes(column: pa.ChunkedArray | pa.Array) -> list[bytes]:
    return [x or b"" for x in pc.cast(column, pa.binary()).to_pylist()]


def steps(raw: list[bytes], most: int = STEP_BYTES) -> Iterator[tuple[int, list[bytes]]]:
    """Runs of texts of about ``most`` bytes, and the index of each run's first text."""
    a, size = 0, 0
    for i, x in enumerate(raw):
        size += len(x)
        if size >= most or i + 1 == len(raw):
            yield a, raw[a : i + 1]
            a, size = i + 1, 0


def seed_rows(batches: Iterable[pa.RecordBatch], buckets: int, length: int = LENGTH, gram: int = GRAM) -> Iterator[pa.RecordBatch]:
    """Step 1, sending side. Columns: text, home."""
    hashes, docs, homes, n_docs, size = [], [], [], 0, 0

    def flush() -> pa.RecordBatch:
        h, d = np.concatenate(hashes), np.concatenate(docs)
        home_of = np.concatenate(homes)
        order = np.argsort(h, kind="stable")
        h, d = h[order] & np.uint64(0xFFFFFFFFFFFF0000), d[order]
        cut, ends = runs(h)
        lens = ends - cut
        many = (np.minimum.reduceat(d, cut) != np.maximum.reduceat(d, cut)) if len(cut) else np.zeros(0, bool)
        solo_h, solo_home, many_h = h[cut[~many]], home_of[d[cut[~many]]], h[cut[many]]
        own = np.flatnonzero(np.repeat(many, lens))
        pair = np.unique(np.stack([h[own], home_of[d[own]].astype(np.uint64)], 1), axis=0) if len(own) else np.zeros((0, 2), np.uint64)
        edge = (np.arange(1, buckets, dtype=object) * (1 << 64) // buckets).astype(np.uint64) if buckets > 1 else np.zeros(0, np.uint64)
        cuts = [np.r_[0, np.searchsorted(x, edge), len(x)] for x in (solo_h, many_h, pair[:, 0])]
        rows = []
        for b in range(buckets):
            s, m, o = (slice(c[b], c[b + 1]) for c in cuts)
            if s.start < s.stop or m.start < m.stop:
                rows.append((b, pack48(solo_h[s]).tobytes(), solo_home[s].astype("<i4").tobytes(), pack48(many_h[m]).tobytes(), pack48(pair[o, 0]).tobytes(), pair[o, 1].astype("<i4").tobytes()))
        return pa.RecordBatch.from_arrays([pa.array(list(c), f.type) for c, f in zip(zip(*rows, strict=True) if rows else [[]] * len(SEEDS), SEEDS, strict=True)], schema=SEEDS)

    for batch in batches:
        raw = column_bytes(batch.column("text"))
        homes.append(batch.column("home").to_numpy(zero_copy_only=False))
        for a, part in steps(raw):
            doc, h, *_ = anchors(part, length, gram)
            hashes.append(h)
            docs.append(doc + n_docs + a)
            size += sum(map(len, part))
        n_docs += len(raw)
        if size >= FLUSH_BYTES:
            yield flush()
            hashes, docs, homes, n_docs, size = [], [], [], 0, 0
    if hashes:
        yield flush()


def live_rows(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Step 1, receiving side: the hashes that two flushes, or two documents of one, hold; by home."""
    rows = [r for b in batches for r in b.to_pylist()]
    solo = [unpack48(r["solo"]) for r in rows]
    home = [np.frombuffer(r["solo_home"], "<i4") for r in rows]
    many = [unpack48(r["many"]) for r in rows]
    if not rows:
        return
    h = np.concatenate(solo + many)
    order = np.argsort(h, kind="stable")
    s = h[order]
    twice = np.zeros(len(h), bool)
    same = s[1:] == s[:-1]
    twice[order[1:][same]] = True
    twice[order[:-1][same]] = True
    n = sum(map(len, solo))
    keep = np.flatnonzero(twice[:n])
    live = np.concatenate([h[keep], *[unpack48(r["own"]) for r in rows]])
    homes = np.concatenate([np.concatenate(home)[keep], *[np.frombuffer(r["own_home"], "<i4") for r in rows]])
    order = np.lexsort((live, homes))
    live, homes = live[order], homes[order]
    out = [(int(homes[a]), pack48(np.unique(live[a:b])).tobytes()) for a, b in zip(*runs(homes), strict=True)]
    yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in out], pa.int32()), pa.array([r[1] for r in out], pa.binary())], schema=LIVE)


def ordered(docs: pa.Table) -> tuple[pa.Table, np.ndarray, list[bytes]]:
    """Rows of a home by id and then text, the ids with nulls as the least, and the texts. Both visits of a home see this order."""
    ids = pc.fill_null(docs.column("doc_id"), NO_ID).to_numpy()
    raw = column_bytes(docs.column("text"))
    order = sorted(range(len(raw)), key=lambda i: (ids[i], raw[i]))
    return docs.take(pa.array(order, pa.int64())), ids[order] if len(order) else ids, [raw[i] for i in order]


def matrix(data: np.ndarray, starts: np.ndarray, lens: np.ndarray, width: int) -> np.ndarray:
    """Slices of ``data`` as rows of ``width`` bytes, zero beyond their length."""
    at = starts[:, None] + np.arange(width)
    out = data[np.minimum(at, len(data) - 1)] if len(data) else np.zeros(at.shape, np.uint8)
    out[np.arange(width) >= lens[:, None]] = 0
    return out


def whole_words(rows: np.ndarray) -> np.ndarray:
    """Byte rows as big-endian words of eight, so that comparing words compares bytes."""
    pad = -rows.shape[1] % 8
    if pad:
        rows = np.concatenate([rows, np.zeros((len(rows), pad), np.uint8)], 1)
    return np.ascontiguousarray(rows).view(">u8").astype(np.uint64)


def leading(data: np.ndarray, at: np.ndarray, gram: int) -> np.ndarray:
    """The first eight bytes (or the whole gram) at each position, as a number that sorts like the bytes."""
    out = np.zeros((len(at), 8), np.uint8)
    width = min(8, gram)
    out[:, :width] = data[at[:, None] + np.arange(width)]
    return out.view(">u8").ravel().astype(np.uint64)


def turned_strings(data: np.ndarray, start: np.ndarray, before: np.ndarray, count: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """All strings of contexts, each turned so that it begins at its anchor: the context, the string's place in it, and the bytes, with the number of bytes before the anchor as the last one."""
    one = np.repeat(np.arange(len(start)), count)
    step = np.arange(len(one)) - np.repeat(np.cumsum(count) - count, count)
    lead = before[one] - step
    rows = data[(start[one] + step)[:, None] + (lead[:, None] + np.arange(length)) % length]
    return one, step, np.concatenate([rows, lead[:, None].astype(np.uint8)], 1)


def suffix_keys(turned: np.ndarray, doc: np.ndarray) -> np.ndarray:
    """Suffixes with their documents, as fixed-width byte strings that sort like (suffix, document)."""
    ids = (doc.astype(np.int64).view(np.uint64) ^ np.uint64(1 << 63)).astype(">u8").view(np.uint8).reshape(-1, 8)
    both = np.ascontiguousarray(np.concatenate([turned, ids], 1))
    return both.view(f"S{both.shape[1]}").ravel()


def key_leads(keys: np.ndarray, gram: int) -> np.ndarray:
    """What ``leading`` gives for the anchors of suffix keys."""
    rows = keys.view(np.uint8).reshape(len(keys), -1) if len(keys) else np.zeros((0, 8), np.uint8)
    return leading(rows.ravel(), np.arange(len(keys)) * rows.shape[1], gram)


def sort_leaf(words: np.ndarray, part: np.ndarray, depth: int) -> np.ndarray:
    """``part`` in the order of its rows from word ``depth`` on: by one word, then runs that are still equal by the next."""
    first = words[part, depth]
    inner = np.argsort(first, kind="stable")
    part, first = part[inner], first[inner]
    fresh = np.r_[True, first[1:] != first[:-1]]
    for w in range(depth + 1, words.shape[1]):
        run = np.cumsum(fresh) - 1
        open_ = np.flatnonzero(np.bincount(run)[run] > 1)
        if not len(open_):
            break
        value = words[part[open_], w]
        inner = np.lexsort((value, run[open_]))
        part[open_] = part[open_][inner]
        value, own = value[inner], run[open_]
        fresh[open_] |= np.r_[True, (value[1:] != value[:-1]) | (own[1:] != own[:-1])]
    return part


def multikey_sort(words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Order of rows by their words, and the number of each sorted row's run of equal rows.

    A multikey quicksort: rows are parted by one word into those below, at and above a pivot; those at it go on with the
    next word. Parts of at most ``LEAF`` rows are sorted at once.
    """
    n, width = words.shape
    order, parts = np.arange(n), [(0, n, 0)]
    while parts:
        low, high, depth = parts.pop()
        if high - low < 2 or depth == width:
            continue
        part = order[low:high]
        if high - low <= LEAF:
            order[low:high] = sort_leaf(words, part, depth)
            continue
        value = words[part, depth]
        spread = np.sort(value[:: max(1, len(value) // 255)])
        pivot = spread[len(spread) // 2]
        below, above = value < pivot, value > pivot
        less, more = part[below], part[above]
        order[low:high] = np.concatenate([less, part[~(below | above)], more])
        parts += [(low, low + len(less), depth), (low + len(less), high - len(more), depth + 1), (high - len(more), high, depth)]
    fresh = np.r_[True, (words[order[1:]] != words[order[:-1]]).any(1)] if n else np.zeros(0, bool)
    return order, np.cumsum(fresh) - 1


def split_repeats(words: np.ndarray, doc: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Among equal rows: whether each row's document is larger than the least one, and whether its run spans two documents."""
    order, run = multikey_sort(words)
    late, shared = np.zeros(len(doc), bool), np.zeros(len(doc), bool)
    if len(doc):
        d = doc[order]
        cut, _ = runs(run)
        least, most = np.minimum.reduceat(d, cut), np.maximum.reduceat(d, cut)
        late[order] = d > least[run]
        shared[order] = (most > least)[run]
    return late, shared


def merge_spans(spans: np.ndarray) -> np.ndarray:
    """Maximal spans of each row, in order; spans that touch become one."""
    if not len(spans):
        return spans
    spans = spans[np.lexsort((spans["start"], spans["row"]))]
    base = spans["row"].astype(np.int64) << 32
    reach = np.maximum.accumulate(base + spans["end"])
    fresh = np.flatnonzero(np.r_[True, (base + spans["start"])[1:] > reach[:-1]])
    out = spans[fresh]
    out["end"] = (reach[np.r_[fresh[1:], len(spans)] - 1]) & 0xFFFFFFFF
    return out


def context_words(context: np.ndarray, meta: np.ndarray) -> np.ndarray:
    return whole_words(np.concatenate([context, meta["before"][:, None], meta["count"][:, None]], 1))


def fold_repeats(meta: np.ndarray, context: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Neighbouring equal contexts of a row as one, as in runs of one character: where one of them is a repeat, all are,
    and what they cover has no gap."""
    if len(meta) < 2:
        return meta, context
    words = context_words(context, meta)
    step = meta["first"][1:].astype(np.int64) - meta["first"][:-1]
    same = (words[1:] == words[:-1]).all(1) & (meta["row"][1:] == meta["row"][:-1]) & (step <= length)
    first = np.flatnonzero(np.r_[True, ~same])
    last = np.r_[first[1:], len(meta)] - 1
    out = meta[first]
    out["extra"] = meta["first"][last] - meta["first"][first]
    return out, context[first]


def context_rows(docs: pa.Table, live: pa.Table, home: int, splitters: np.ndarray, length: int = LENGTH, gram: int = GRAM) -> pa.Table:
    """Step 2: contexts of a home's live anchors by bucket, and the spans that the home can decide alone."""
    alive = np.unique(np.concatenate([unpack48(x) for x in live.column("live").to_pylist()] or [np.zeros(0, np.uint64)]))
    _, ids, raw = ordered(docs)
    metas, contexts, width = [], [], 2 * length - gram
    if len(alive):
        for a, part in steps(raw):
            doc, h, where, begin, end, data = anchors(part, length, gram)
            cut = h & np.uint64(0xFFFFFFFFFFFF0000)
            hit = np.flatnonzero(alive[np.minimum(np.searchsorted(alive, cut), len(alive) - 1)] == cut)
            if not len(hit):
                continue
            offset = (np.cumsum([0, *map(len, part)])[:-1])[doc[hit]]
            m = np.zeros(len(hit), META)
            m["row"], m["doc"], m["first"] = doc[hit] + a, ids[doc[hit] + a], begin[hit] - offset
            m["before"], m["count"] = where[hit] - begin[hit], end[hit] - begin[hit] + 1
            metas.append(m)
            contexts.append(matrix(data, begin[hit], length + end[hit] - begin[hit], width))
    if not metas:
        return CONTEXTS.empty_table()
    meta, context = np.concatenate(metas), np.concatenate(contexts)
    late, _ = split_repeats(context_words(context, meta), meta["doc"])
    spans = np.zeros(int(late.sum()), SPAN)
    spans["row"], spans["start"], spans["end"] = meta["row"][late], meta["first"][late], meta["first"][late] + length - 1 + meta["count"][late]
    spans = merge_spans(spans)
    meta, context = fold_repeats(meta[~late], context[~late], length)
    at, bucket = bucket_of(meta, context, splitters, length, gram)
    order = np.argsort(bucket, kind="stable")
    meta, context, bucket = meta[at[order]], context[at[order]], bucket[order]
    lens = length - 1 + meta["count"].astype(np.int64)
    edges = np.searchsorted(bucket, np.arange(len(splitters) + 2))
    rows, given, pack = [], home % (len(splitters) + 1), zstandard.ZstdCompressor(level=1)
    for b in range(len(splitters) + 1):
        s = slice(edges[b], edges[b + 1])
        if s.start < s.stop or (b == given and len(spans)):
            keep = np.arange(width) < lens[s, None]
            rows.append((b, home, pack.compress(meta[s].tobytes()), pack.compress(context[s][keep].tobytes()), spans.tobytes() if b == given else b""))
    del metas, contexts, meta, context
    give_back()
    return pa.Table.from_arrays([pa.array(list(c), f.type) for c, f in zip(zip(*rows, strict=True), CONTEXTS, strict=True)], schema=CONTEXTS)


def bucket_of(meta: np.ndarray, context: np.ndarray, splitters: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, np.ndarray]:
    """The buckets that contexts go to: the context, and a bucket that holds one of its strings.

    Between splitters with other leading bytes all strings of a context are in one bucket; only where a splitter shares
    them are the strings written out.
    """
    width, none = context.shape[1], np.zeros(0, np.int64)
    flat = context.ravel()
    lead = leading(flat, np.arange(len(meta)) * width + meta["before"], gram)
    marks = key_leads(splitters, gram)
    low, high = np.searchsorted(marks, lead, "left"), np.searchsorted(marks, lead, "right")
    at, bucket = [np.flatnonzero(low == high)], [low[low == high]]
    wide = np.flatnonzero(low != high)
    for a in range(0, len(wide), SLICE):
        some = wide[a : a + SLICE]
        one, _, turned = turned_strings(flat, some * width, meta["before"][some].astype(np.int64), meta["count"][some].astype(np.int64), length)
        found = np.searchsorted(splitters, suffix_keys(turned, meta["doc"][some][one]), "right")
        pairs = np.unique(np.stack([some[one], found], 1), axis=0)
        at.append(pairs[:, 0])
        bucket.append(pairs[:, 1])
    return np.concatenate([none, *at]), np.concatenate([none, *bucket])


def bucket_spans(batches: Iterable[pa.RecordBatch], splitters: np.ndarray, all_homes: int, length: int = LENGTH, gram: int = GRAM) -> Iterator[pa.RecordBatch]:
    """Step 3: sort the suffixes of one bucket and pass on the spans of its repeats by home. Spans of the run at the lower
    end come apart (``open``); if the run at the upper end ``goes_on``, a row tells each of ``all_homes``."""
    metas, homes, flat, own, unpack, bucket = [], [], [], [], zstandard.ZstdDecompressor(), 0
    for batch in batches:
        for bucket, home, meta, context, spans in zip(*(batch.column(c).to_pylist() for c in ("bucket", "home", "meta", "context", "spans")), strict=True):  # noqa: B007
            m = np.frombuffer(unpack.decompress(meta), META)
            metas.append(m)
            homes.append(np.full(len(m), home, np.int32))
            flat.append(unpack.decompress(context))
            if spans:
                own.append((home, np.frombuffer(spans, SPAN)))
    if not metas:
        return
    meta, home = np.concatenate(metas), np.concatenate(homes)
    data = np.frombuffer(b"".join(flat), np.uint8)
    del flat, metas
    width = 2 * length - gram
    lens = length - 1 + meta["count"].astype(np.int64)
    starts = np.cumsum(lens) - lens
    found: list[tuple[np.ndarray, np.ndarray]] = []
    pending: list[tuple[np.ndarray, np.ndarray]] = []
    low, high = splitters[bucket - 1 : bucket] if bucket else splitters[:0], splitters[bucket : bucket + 1]
    marks, goes_on = key_leads(np.concatenate([low, high]), gram), False
    ends = [k.view(np.uint8)[: length + 1] if len(k) else None for k in (low, high)]  # suffixes without their documents

    def note(to: list, rec: np.ndarray, start: np.ndarray, end: np.ndarray) -> None:
        s = np.zeros(len(rec), SPAN)
        s["row"], s["start"], s["end"] = meta["row"][rec], start, end + meta["extra"][rec]
        to.append((home[rec], s))

    # anchors that two documents of this bucket share, or that lie at its ends; the others cannot repeat
    at_end = np.isin(leading(data, starts + meta["before"], gram), marks) if len(meta) else np.zeros(0, bool)
    grams = whole_words(data[(starts + meta["before"])[:, None] + np.arange(gram)]) if len(meta) else np.zeros((0, 3), np.uint64)
    order, run = multikey_sort(grams)
    del grams
    d = meta["doc"][order]
    cut, _ = runs(run)
    shared = (np.minimum.reduceat(d, cut) != np.maximum.reduceat(d, cut)) | np.logical_or.reduceat(at_end[order], cut) if len(cut) else np.zeros(0, bool)
    rec, run = order[shared[run]], run[shared[run]]
    # whole runs, a few thousand records at a time: each gives some ten strings of 50 bytes
    parts, a = [], 0
    for e in np.flatnonzero(np.r_[run[1:] != run[:-1], True]) + 1 if len(run) else []:
        if e - a >= SLICE:
            parts.append(rec[a:e])
            a = e
    if a < len(rec):
        parts.append(rec[a:])
    for part in parts:
        late, _ = split_repeats(context_words(matrix(data, starts[part], lens[part], width), meta[part]), meta["doc"][part])
        note(found, part[late], meta["first"][part[late]], meta["first"][part[late]] + lens[part[late]])
        part = part[~late]
        one, step, turned = turned_strings(data, starts[part], meta["before"][part].astype(np.int64), meta["count"][part].astype(np.int64), length)
        one = part[one]
        if at_end[one].any():  # of contexts at the bucket's ends only some strings are its own
            edge = np.flatnonzero(at_end[one])
            keys = suffix_keys(turned[edge], meta["doc"][one[edge]])
            inside = np.ones(len(one), bool)
            inside[edge] = (keys >= low[0] if len(low) else True) & (keys < high[0] if len(high) else True)
            one, step, turned = one[inside], step[inside], turned[inside]
        late, _ = split_repeats(whole_words(turned), meta["doc"][one])
        start = meta["first"][one] + step
        note(found, one[late], start[late], start[late] + length)
        if ends[0] is not None and at_end[one].any():
            first = (turned == ends[0]).all(1) & ~late
            note(pending, one[first], start[first], start[first] + length)
        goes_on |= ends[1] is not None and bool((turned == ends[1]).all(1).any())
    for h, spans in own:
        found.append((np.full(len(spans), h, np.int32), spans))

    def by_home(parts: list) -> dict[int, bytes]:
        if not parts:
            return {}
        homes, spans = np.concatenate([f[0] for f in parts]), np.concatenate([f[1] for f in parts])
        order = np.argsort(homes, kind="stable")
        homes, spans = homes[order], spans[order]
        return {int(homes[a]): merge_spans(spans[a:b]).tobytes() for a, b in zip(*runs(homes), strict=True)}

    closed, open_ = by_home(found), by_home(pending)
    rows = [(h, closed.get(h, b""), bucket, open_.get(h, b""), bool(goes_on)) for h in (range(all_homes) if goes_on else sorted(closed | open_))]
    if rows:
        yield pa.RecordBatch.from_arrays([pa.array(list(c), f.type) for c, f in zip(zip(*rows, strict=True), SPANS, strict=True)], schema=SPANS)


def carried_buckets(splitters: np.ndarray, goes_on: set[int], length: int) -> frozenset[int]:
    """Buckets whose lower end continues a run that an earlier bucket holds."""
    heads = [k.ljust(splitters.itemsize, b"\0")[: length + 1] for k in splitters.tolist()]
    ending = {heads[b]: b for b in sorted(goes_on, reverse=True)}  # the first bucket that ends with the string
    return frozenset(b + 1 for b, h in enumerate(heads) if ending.get(h, b + 1) <= b)


def cut_rows(docs: pa.Table, spans: pa.Table, keep: str, splitters: np.ndarray, length: int = LENGTH) -> pa.Table:
    """Step 4: texts of a home without their spans, as ``keep`` says. Open spans count if their bucket is carried into."""
    table, _, raw = ordered(docs)
    carried = carried_buckets(splitters, set(spans.filter(spans.column("goes_on")).column("bucket").to_pylist()), length)
    cuts = spans.column("spans").to_pylist() + [x for x, b in zip(spans.column("open").to_pylist(), spans.column("bucket").to_pylist(), strict=True) if b in carried]
    merged = merge_spans(np.concatenate([np.frombuffer(x, SPAN) for x in cuts] or [np.zeros(0, SPAN)]))
    edges = np.searchsorted(merged["row"], np.arange(len(raw) + 1))
    kept, removed = [], []
    start, end = merged["start"].tolist(), merged["end"].tolist()
    for i, text in enumerate(raw):
        a, b = int(edges[i]), int(edges[i + 1])
        if a == b:
            kept.append(text)
            removed.append(0)
            continue
        parts, at, gone = [], 0, 0
        for j in range(a, b):
            parts.append(text[at : start[j]])
            at = end[j]
            gone += end[j] - start[j]
        parts.append(text[at:])
        kept.append(b"".join(parts))
        removed.append(gone)
    table = table.drop_columns(["home", "text"])
    table = table.append_column("n_bytes", pa.array([len(x) for x in raw], pa.int64())).append_column("n_removed", pa.array(removed, pa.int64())).append_column("n_spans", pa.array(np.diff(edges), pa.int64()))
    if keep == "digest":
        return table.append_column(KEPT[keep][0], pa.array([hashlib.sha256(x).hexdigest() for x in kept], pa.string()))
    if keep == "text":
        return table.append_column(KEPT[keep][0], pa.array([x.decode("utf-8", "ignore") for x in kept], pa.string()))
    return table.append_column(KEPT[keep][0], pa.array(kept, pa.binary()))


def suffix_splitters(docs: DataFrame, buckets: int, sample: int = SAMPLE_DOCS, length: int = LENGTH, gram: int = GRAM) -> np.ndarray:
    """Splitters: suffixes of anchors with their documents, from ``SAMPLE_EACH`` anchors of about ``sample`` documents chosen by a hash of the id."""
    width = length + 9

    def lead(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out, ids = [], pc.fill_null(batch.column("doc_id"), NO_ID).to_numpy()
            for a, part in steps(column_bytes(batch.column("text"))):
                doc, _, where, begin, end, data = anchors(part, length, gram)
                nth = np.arange(len(doc)) - np.searchsorted(doc, doc)
                total = np.bincount(doc)[doc] if len(doc) else doc
                some = np.flatnonzero(nth % np.maximum(1, -(-total // SAMPLE_EACH)) == 0)  # an even spread over each text
                start = begin[some] + nth[some] % (end[some] - begin[some] + 1)
                _, _, turned = turned_strings(data, start, where[some] - start, np.ones(len(some), np.int64), length)
                out += [k.ljust(width, b"\0") for k in suffix_keys(turned, ids[doc[some] + a]).tolist()]
            yield pa.RecordBatch.from_arrays([pa.array(out, pa.binary())], names=["key"])

    none = np.zeros(0, f"S{width}")
    if buckets < 2:
        return none
    every = max(1, docs.count() // sample)
    chosen = docs.where(F.pmod(F.xxhash64("doc_id", F.lit(23)), F.lit(every)) == 0)
    found = np.sort(np.array([bytes(k) for k in chosen.select("doc_id", "text").mapInArrow(freeing(lead), "key binary").toPandas()["key"]], none.dtype))
    return np.unique(found[np.arange(1, buckets) * len(found) // buckets]) if len(found) else none


def remove_repeats(docs: DataFrame, length: int = LENGTH, text: str = "text", doc_id: str = "doc_id", keep: str = "bytes", buckets: int | None = None) -> DataFrame:
    """doc_id, the other columns of ``docs`` (not with digests), n_bytes, n_removed, n_spans and ``kept`` or ``kept_sha256`` (see ``KEPT``).

    The added columns take a leading underscore where ``docs`` has such a name. ``length`` is at least 2 and at most 128.
    """
    if not 2 <= length <= 128:
        raise ValueError("length must be from 2 to 128")
    spark, gram = docs.sparkSession, min(GRAM, max(1, length // 2))
    buckets = buckets or partitions(spark)
    others = [] if keep == "digest" else [c for c in docs.columns if c not in (text, doc_id)]
    named = [F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(others)]
    rows = docs.select(F.col(f"`{doc_id}`").cast("long").alias("doc_id"), F.coalesce(F.col(f"`{text}`"), F.lit("")).alias("text"), *named)
    # a home is a hash of the whole row, so that rows that share an id, or have none, are spread
    whole = [c for c in rows.columns if not any(k in rows.schema[c].dataType.simpleString() for k in ("map<", "variant"))]
    rows = rows.withColumn("home", F.pmod(F.xxhash64(*whole), F.lit(buckets)).cast("int"))
    splitters = suffix_splitters(rows.select("doc_id", "text"), buckets, length=length, gram=gram)
    seeds = rows.select("text", "home").mapInArrow(freeing(lambda b: seed_rows(b, buckets, length, gram)), ddl(SEEDS))
    live = seeds.repartitionById(buckets, "bucket").mapInArrow(freeing(live_rows), ddl(LIVE))
    by_home = rows.groupBy("home")
    contexts = by_home.cogroup(live.groupBy("home")).applyInArrow(
        lambda key, left, right: context_rows(left, right, key[0].as_py(), splitters, length, gram) if len(left) else CONTEXTS.empty_table(), ddl(CONTEXTS)
    )
    # spans and flags stay in the job, so that the documents' one exchange by home serves both cogroups
    spans = contexts.repartitionById(len(splitters) + 1, "bucket").mapInArrow(freeing(lambda b: bucket_spans(b, splitters, buckets, length, gram)), ddl(SPANS))
    counts = [T.StructField(c, T.LongType()) for c in ("n_bytes", "n_removed", "n_spans")]
    name, kind = KEPT[keep]
    schema = T.StructType([T.StructField("doc_id", T.LongType()), *rows.schema.fields[2:-1], *counts, T.StructField(name, T.BinaryType() if kind == "binary" else T.StringType())])
    done = by_home.cogroup(spans.groupBy("home")).applyInArrow(lambda left, right: cut_rows(left, right, keep, splitters, length), schema)
    names = [free_column(docs.select(*[f"`{c}`" for c in others]) if others else docs.select(), c) for c in ("n_bytes", "n_removed", "n_spans", done.columns[-1])]
    return done.select("doc_id", *[F.col(f"c{i}").alias(c) for i, c in enumerate(others)], *[F.col(c).alias(n) for c, n in zip(done.columns[-4:], names, strict=True)])


def remove_repeats_from(docs: DataFrame, length: int = LENGTH) -> DataFrame:
    """The columns of ``docs`` with repeats cut out of ``text`` and ``n_chars`` counted anew; emptied documents go."""
    found = remove_repeats(docs, length, keep="text")
    removed, kept = found.columns[-3], found.columns[-1]
    new = {"text": F.col(kept), "n_chars": F.length(kept).cast("long")}
    return found.where((F.col(removed) == 0) | (F.length(kept) > 0)).select(*[new.get(c, F.col(f"`{c}`")).alias(c) for c in docs.columns])
