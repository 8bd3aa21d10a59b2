"""Passages that occur again elsewhere in a corpus: the distributed frame that the byte and word methods share.

A window is `window` consecutive symbols (bytes, or words) of one document. Every window names one anchor, the
smallest gram in it, so equal windows meet wherever they lie. Five steps, each a hash exchange of packed arrays:

1. each shard of documents sends the anchors it holds, each once, to buckets by hash;
2. a bucket answers each shard with those of its anchors that occur more than once in the corpus;
3. each shard sends, for those only, the stretch of text that the anchor's windows cover (a stretch that repeats
   within the shard is settled there);
4. a bucket finds the windows of its stretches that occurred before (suffix array or relative parsing). Anchors
   of very many places are dealt over several buckets first; windows that are first there go on by fingerprint
   to step 5, where sorted lists of several buckets are merged by binary search;
5. each shard removes the spans that came back.

No step gathers a group that grows with the corpus: shards and buckets are sized in bytes, a frequent anchor is
split by its count, and identical stretches collapse where they meet. Everything is a function of the input, so a
lost executor's part is computed again with the same result.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .kernels import U, anchor_runs, byte_grams, give_back, isin_sorted, range_hash, runs_of, sort_by, spread, word_grams
from .shards import SHARD, deal, ids_of, packed, table, text_bytes, unpack

#: Places of one anchor from which it is dealt over several buckets.
FREQUENT = 4096
#: Symbols that one suffix array or reference block takes at most (a single anchor's stretches stay below it).
BLOCK = 1 << 20

#: Bytes of text whose anchors one bucket of step 2 takes.
HELD_BYTES = 16 << 20

#: A message of step 1 holds about shard bytes * bucket bytes / total bytes / 42 anchors. Shards and buckets of large
#: inputs grow with the root of the total, by this factor, so that it holds some 16 at least, whatever the total.
MESSAGE = 84

STRETCH = np.dtype([("key", "<u8"), ("doc", "<i8"), ("row", "<i4"), ("start", "<i4"), ("windows", "<i4"), ("bytes", "<i4"), ("more", "<i4"), ("split", "<i4")])
PLACE = np.dtype([("row", "<i4"), ("start", "<i4")])
SPAN = np.dtype([("row", "<i4"), ("start", "<i4"), ("end", "<i4")])
FIRST = np.dtype([("a", "<u8"), ("b", "<u8"), ("doc", "<i8"), ("shard", "<i4"), ("row", "<i4"), ("start", "<i4")])

HELD = pa.schema([("bucket", pa.int32()), (SHARD, pa.int32()), ("grams", pa.binary()), ("counts", pa.binary())])
SENT = pa.schema([("bucket", pa.int64()), ("part", pa.int32()), (SHARD, pa.int32()), ("kind", pa.int32()), ("meta", pa.binary()), ("more", pa.binary()), ("text", pa.binary())])
SENT_DDL = f"bucket long, part int, {SHARD} int, kind int, meta binary, more binary, text binary"
#: Kinds of message: stretches of text; spans to remove; windows that are first in their bucket.
STRETCHES, SPANS, FIRSTS = 0, 1, 2


@dataclass(frozen=True)
class Unit:
    """What a symbol is, and how a block of stretches is searched.

    same_doc: whether an earlier place in the same document counts. search(block) gives, for each window of the
    block's stretches, whether it occurred before.
    """

    words: bool
    window: int
    gram: int
    same_doc: bool
    search: Callable[[Block], np.ndarray]


class Shard:
    """The rows of one shard in a fixed order, as one array of symbols."""

    def __init__(self, rows: pa.Table, unit: Unit):
        ids = ids_of(rows["doc_id"])
        texts = [(x or "").encode() for x in rows["text"].to_pylist()]
        if unit.words:
            texts = [b" ".join(x.split()) for x in texts]
        self.order = sorted(range(len(ids)), key=lambda i: (ids[i], texts[i]))
        self.doc = ids[self.order] if len(ids) else ids
        self.texts = [texts[i] for i in self.order]
        self.unit = unit
        if unit.words:
            kept = [x + b" " for x in self.texts]
            self.bytes = b"".join(kept)
            self.buf = np.frombuffer(self.bytes, np.uint8)
            space = self.buf == 32
            counts = np.array([x.count(b" ") if len(x) > 1 else 0 for x in kept], np.int64)
            ends = np.flatnonzero(space)
            begins = np.concatenate([[0], ends[:-1] + 1]) if len(ends) else ends
            real = ends > begins  # a text without words leaves one bare space
            self.word_start, self.word_end = begins[real], ends[real]
            sizes = counts
        else:
            self.bytes = b"".join(self.texts)
            self.buf = np.frombuffer(self.bytes, np.uint8)
            sizes = np.array([len(x) for x in self.texts], np.int64)
        self.size = sizes
        self.end = np.cumsum(sizes)
        self.start = self.end - sizes

    def runs(self):
        """Row, first window, number of windows and gram of each anchor's run."""
        u = self.unit
        grams = word_grams(range_hash(self.buf, self.word_start, self.word_end), u.gram) if u.words else byte_grams(self.buf, u.gram)
        row, first, n, at = anchor_runs(grams, self.start, self.end, u.window, u.gram)
        return row, first, n, grams[at]

    def slice(self, first: np.ndarray, n: np.ndarray) -> tuple[list[int], list[int]]:
        last = first + n + self.unit.window - 1
        if self.unit.words:
            return self.word_start[first].tolist(), self.word_end[last - 1].tolist()
        return first.tolist(), last.tolist()


class Block:
    """Distinct stretches of text, ordered by document and place, as one array of symbols.

    buf: their bytes. start, count: first symbol and number of windows of each. doc: the document. For words,
    word_start and word_end give the bytes of a symbol.
    """

    def __init__(self, unit: Unit, texts: list[bytes], doc: np.ndarray, windows: np.ndarray):
        self.unit, self.doc, self.count = unit, doc, windows
        if unit.words:
            self.buf = np.frombuffer(b"".join(x + b" " for x in texts), np.uint8)
            self.word_end = np.flatnonzero(self.buf == 32)
            self.word_start = np.concatenate([[0], self.word_end[:-1] + 1]) if len(self.word_end) else self.word_end
            size = windows + unit.window - 1
        else:
            self.buf = np.frombuffer(b"".join(texts), np.uint8)
            size = np.array([len(x) for x in texts], np.int64)
        self.size = size
        self.start = np.cumsum(size) - size

    def windows(self) -> tuple[np.ndarray, np.ndarray]:
        """First symbol and stretch of each window."""
        return spread(self.start, self.count), np.repeat(np.arange(len(self.count)), self.count)

    def fingerprints(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        w = self.unit.window
        a, b = (self.word_start[at], self.word_end[at + w - 1]) if self.unit.words else (at, at + w)
        return range_hash(self.buf, a, b), range_hash(self.buf, a, b, second=True)


def earlier(unit: Unit, group: np.ndarray, doc: np.ndarray) -> np.ndarray:
    """For windows in order of document and place: whether one of the same group came before.

    group: a number for each window, the same for equal windows.
    """
    n = len(group)
    if not n:
        return np.zeros(0, bool)
    first = np.full(int(group.max()) + 1, n, np.int64)
    np.minimum.at(first, group, np.arange(n))
    lead = first[group]
    return lead < np.arange(n) if unit.same_doc else doc[lead] < doc


def _message(out: dict[str, list], bucket: int, part: int, shard: int, kind: int, meta: bytes, more: bytes = b"", text: bytes = b"") -> None:
    for k, v in zip(SENT.names, (bucket, part, shard, kind, meta, more, text), strict=True):
        out[k].append(v)


def _spans(out: dict[str, list], shard: np.ndarray, spans: np.ndarray) -> None:
    """Spans go to their own shards; a bucket below zero is left alone by what lies between."""
    if not len(spans):
        return
    order = sort_by(shard, spans["row"], spans["start"])
    shard, spans = shard[order], spans[order]
    edge = np.flatnonzero(np.diff(shard)) + 1
    for part in np.split(np.arange(len(shard)), edge):
        s = int(shard[part[0]])
        _message(out, -1 - s, 0, s, SPANS, packed(spans[part]))


def hold(unit: Unit, buckets: int) -> Callable[[pa.Table], pa.Table]:
    """Step 1."""

    def run(rows: pa.Table) -> pa.Table:
        shard = rows[SHARD][0].as_py()
        _, _, _, grams = Shard(rows, unit).runs()
        grams, counts = np.unique(grams, return_counts=True)
        bucket = (grams % U(buckets)).astype(np.int64)
        order = np.argsort(bucket, kind="stable")
        edge = np.flatnonzero(np.diff(bucket[order])) + 1
        out: dict[str, list] = {k: [] for k in HELD.names}
        for part in np.split(order, edge) if len(order) else []:
            for k, v in zip(HELD.names, (int(bucket[part[0]]), shard, packed(grams[part]), packed(np.minimum(counts[part], 2**31).astype("<u4"))), strict=True):
                out[k].append(v)
        return table(HELD, out)

    return run


def share(rows: pa.Table) -> pa.Table:
    """Step 2: the grams of each message that occur twice or more, with their counts."""
    held, counts = unpack(rows["grams"], "<u8"), unpack(rows["counts"], "<u4")
    grams, place = np.unique(np.concatenate(held), return_inverse=True)
    total = np.bincount(place.ravel(), weights=np.concatenate(counts).astype(np.float64)).astype(np.int64)
    shared = total >= 2
    out: dict[str, list] = {k: [] for k in HELD.names}
    done = 0
    for bucket, shard, own in zip(rows["bucket"].to_pylist(), rows[SHARD].to_pylist(), held, strict=True):
        at = place.ravel()[done : done + len(own)]
        done += len(own)
        if (keep := shared[at]).any():
            for k, v in zip(HELD.names, (bucket, shard, packed(own[keep]), packed(np.minimum(total[at[keep]], 2**31).astype("<u4"))), strict=True):
                out[k].append(v)
    return table(HELD, out)


def send(unit: Unit, buckets: int) -> Callable[[pa.Table, pa.Table], pa.Table]:
    """Step 3."""

    def run(rows: pa.Table, answers: pa.Table) -> pa.Table:
        out: dict[str, list] = {k: [] for k in SENT.names}
        if not rows.num_rows or not answers.num_rows:
            return table(SENT, out)
        shard_id = rows[SHARD][0].as_py()
        shard = Shard(rows, unit)
        known, total = np.concatenate(unpack(answers["grams"], "<u8")), np.concatenate(unpack(answers["counts"], "<u4"))
        order = np.argsort(known)
        known, total = known[order], total[order]
        row, first, n, grams = shard.runs()
        at, found = isin_sorted(grams, known)
        row, first, n, grams, total = row[found], first[found], n[found], grams[found], total[at[found]]
        begin, end = shard.slice(first, n)
        text, docs, seen = shard.bytes, shard.doc[row].tolist(), {}
        lead = []  # the place of the first stretch of the same text
        for i, (a, b) in enumerate(zip(begin, end, strict=True)):
            lead.append(seen.setdefault(text[a:b], i))
        lead = np.array(lead, np.int64)
        own = np.arange(len(lead))
        local = first - shard.start[row]
        repeat = lead < own
        drop = repeat if unit.same_doc else repeat & (shard.doc[row][lead] < shard.doc[row])
        spans = np.zeros(int(drop.sum()), SPAN)
        spans["row"], spans["start"], spans["end"] = row[drop], local[drop], (local + n + unit.window - 1)[drop]
        _spans(out, np.full(len(spans), shard_id, np.int32), spans)
        ship = np.flatnonzero(~repeat)
        extra = np.flatnonzero(repeat & ~drop)  # the same text again in the same document
        extra = extra[np.argsort(lead[extra], kind="stable")]
        extra_of = np.searchsorted(lead[extra], ship), np.searchsorted(lead[extra], ship, side="right")
        parts = np.maximum(1, -(-total[ship].astype(np.int64) // FREQUENT))
        bucket = ((grams[ship] >> U(20)) % U(buckets)).astype(np.int64)
        part = np.where(parts > 1, shard_id * 2654435761 % (1 << 32) % parts, 0)
        meta = np.zeros(len(ship), STRETCH)
        for k, v in (("key", grams[ship]), ("doc", shard.doc[row[ship]]), ("row", row[ship]), ("start", local[ship]), ("windows", n[ship]), ("more", extra_of[1] - extra_of[0]), ("split", parts > 1)):
            meta[k] = v
        meta["bytes"] = np.array(end, np.int64)[ship] - np.array(begin, np.int64)[ship] if len(ship) else 0
        places = np.zeros(len(extra), PLACE)
        places["row"], places["start"] = row[extra], local[extra]
        order = sort_by(bucket, part)
        edge = np.flatnonzero((np.diff(bucket[order]) != 0) | (np.diff(part[order]) != 0)) + 1
        for group in np.split(order, edge) if len(order) else []:
            more = spread(extra_of[0][group], (extra_of[1] - extra_of[0])[group])
            _message(out, int(bucket[group[0]]), int(part[group[0]]), shard_id, STRETCHES, packed(meta[group]), packed(places[more]), b"".join(text[begin[i] : end[i]] for i in ship[group].tolist()))
        return table(SENT, out)

    return run


def _passed(rows: pa.Table, out: dict[str, list], keep) -> None:
    for i in np.flatnonzero(keep).tolist():
        for k in SENT.names:
            out[k].append(rows[k][i].as_py())


def search(unit: Unit, buckets: int) -> Callable[[pa.Table], pa.Table]:
    """Step 4."""

    def run(rows: pa.Table) -> pa.Table:
        out: dict[str, list] = {k: [] for k in SENT.names}
        kind = rows["kind"].to_numpy()
        _passed(rows, out, kind != STRETCHES)
        rows = rows.filter(pa.array(kind == STRETCHES))
        if not rows.num_rows:
            return table(SENT, out)
        metas = unpack(rows["meta"], STRETCH)
        meta = np.concatenate(metas)
        shard = np.repeat(rows[SHARD].to_numpy(), [len(x) for x in metas])
        places = np.concatenate(unpack(rows["more"], PLACE))
        text = b"".join(x.as_py() for x in rows["text"])
        stop = np.cumsum(meta["bytes"].astype(np.int64))
        stop_more = np.cumsum(meta["more"].astype(np.int64))
        order = sort_by(meta["doc"], shard, meta["row"], meta["start"])
        meta, shard, end, end_more = meta[order], shard[order], stop[order], stop_more[order]
        begin = (end - meta["bytes"]).tolist()
        end = end.tolist()
        seen: dict[bytes, int] = {}
        lead = np.array([seen.setdefault(text[a:b], i) for i, (a, b) in enumerate(zip(begin, end, strict=True))], np.int64)
        again = lead < np.arange(len(lead))
        # which places share the verdict of which distinct stretch
        spans_of = []

        def give(which: np.ndarray, a: np.ndarray, b: np.ndarray) -> None:
            """Remove symbols a to b of stretches, there and at their further places."""
            s = np.zeros(len(which), SPAN)
            s["row"], s["start"], s["end"] = meta["row"][which], meta["start"][which] + a, meta["start"][which] + b
            spans_of.append((shard[which], s))
            m = meta["more"][which].astype(np.int64)
            if m.any():
                p = places[spread(end_more[which] - m, m)]
                s = np.zeros(len(p), SPAN)
                s["row"], s["start"], s["end"] = p["row"], p["start"] + np.repeat(a, m), p["start"] + np.repeat(b, m)
                spans_of.append((np.repeat(shard[which], m), s))

        whole = np.flatnonzero(again & ((meta["doc"][lead] < meta["doc"]) | unit.same_doc))
        give(whole, np.zeros(len(whole), np.int64), meta["windows"][whole].astype(np.int64) + unit.window - 1)
        alone = np.flatnonzero(~again)
        firsts = []
        by_key = alone[np.argsort(meta["key"][alone], kind="stable")]
        size = (meta["windows"][by_key] + unit.window - 1).astype(np.int64)
        new = np.append(True, np.diff(meta["key"][by_key]) != 0) if len(by_key) else np.zeros(0, bool)
        key_at = np.flatnonzero(new)
        key_size = np.add.reduceat(size, key_at) if len(key_at) else size
        several = np.diff(np.append(key_at, len(by_key))) > 1
        split = meta["split"][by_key][key_at] > 0 if len(key_at) else several
        block, filled, blocks = [], 0, []
        for k in np.flatnonzero(several | split).tolist():  # a single stretch alone under its anchor has no equal
            if filled and filled + key_size[k] > BLOCK:
                blocks.append(block)
                block, filled = [], 0
            block.append(k)
            filled += int(key_size[k])
        blocks += [block] if block else []
        key_end = np.append(key_at[1:], len(by_key))
        for block in blocks:
            chosen = np.sort(np.concatenate([by_key[key_at[k] : key_end[k]] for k in block]))  # back in order of place
            b = Block(unit, [text[begin[i] : end[i]] for i in chosen.tolist()], meta["doc"][chosen], meta["windows"][chosen].astype(np.int64))
            found = unit.search(b)
            at, owner = b.windows()
            offset = at - b.start[owner]
            # runs of windows within one stretch
            gap = np.append(True, owner[1:] != owner[:-1]) if len(owner) else np.zeros(0, bool)
            first = np.flatnonzero(found & (gap | np.append(True, ~found[:-1])))
            last = np.flatnonzero(found & (np.append(gap[1:], True) | np.append(~found[1:], True)))
            give(chosen[owner[first]], offset[first], offset[last] + unit.window)
            rest = ~found & (meta["split"][chosen][owner] > 0)
            if rest.any():
                f = np.zeros(int(rest.sum()), FIRST)
                f["a"], f["b"] = b.fingerprints(at[rest])
                o = chosen[owner[rest]]
                f["doc"], f["shard"], f["row"], f["start"] = meta["doc"][o], shard[o], meta["row"][o], meta["start"][o] + offset[rest]
                firsts.append(f)
                # further places in the same document share the verdict
                m = meta["more"][o].astype(np.int64)
                if m.any():
                    p = places[spread(end_more[o] - m, m)]
                    g = np.repeat(f, m)
                    g["row"], g["start"] = p["row"], p["start"] + np.repeat(offset[rest], m)
                    firsts.append(g)
        if spans_of:
            _spans(out, np.concatenate([x for x, _ in spans_of]), np.concatenate([x for _, x in spans_of]))
        if firsts:
            f = np.concatenate(firsts)
            bucket = (f["a"] % U(buckets)).astype(np.int64)
            order = sort_by(bucket, f["a"], f["b"])
            for part in np.split(order, np.flatnonzero(np.diff(bucket[order])) + 1):
                _message(out, int(bucket[part[0]]), 0, -1, FIRSTS, packed(f[part]))
        return table(SENT, out)

    return run


def merge(unit: Unit) -> Callable[[pa.Table], pa.Table]:
    """Step 4, for frequent anchors: sorted lists of several buckets, merged by binary search."""

    def run(rows: pa.Table) -> pa.Table:
        out: dict[str, list] = {k: [] for k in SENT.names}
        kind = rows["kind"].to_numpy()
        _passed(rows, out, kind != FIRSTS)
        lists = unpack(rows.filter(pa.array(kind == FIRSTS))["meta"], FIRST)
        if lists:
            f = np.concatenate(lists)
            order = sort_by(f["doc"], f["shard"], f["row"], f["start"])
            f = f[order]
            names = np.unique(f["a"])
            at = np.searchsorted(names, f["a"])
            # equal first halves with unequal second halves part here
            by = sort_by(at, f["b"])
            new = np.append(True, (np.diff(at[by]) != 0) | (np.diff(f["b"][by]) != 0))
            group = np.empty(len(f), np.int64)
            group[by] = np.cumsum(new) - 1
            found = np.flatnonzero(earlier(unit, group, f["doc"]))
            s = np.zeros(len(found), SPAN)
            s["row"], s["start"], s["end"] = f["row"][found], f["start"][found], f["start"][found] + unit.window
            _spans(out, f["shard"][found], s)
        return table(SENT, out)

    return run


def settle(unit: Unit, kept: bool, schema: pa.Schema) -> Callable[[pa.Table, pa.Table], pa.Table]:
    """Step 5: `kept` gives the rows as they came with what is left of the text, else a report of each."""
    import hashlib

    def run(rows: pa.Table, spans: pa.Table) -> pa.Table:
        if not rows.num_rows:
            return schema.empty_table()
        shard = Shard(rows, unit)
        edge = np.zeros(int(shard.size.sum()) + 1, np.int32)
        for s in unpack(spans["meta"], SPAN) if spans.num_rows else []:
            at = shard.start[s["row"]]
            np.add.at(edge, at + s["start"], 1)
            np.add.at(edge, at + s["end"], -1)
        gone = np.cumsum(edge[:-1]) > 0
        removed = np.concatenate([[0], np.cumsum(gone)])
        removed = removed[shard.end] - removed[shard.start]
        left, spans_out = [], []
        for i, text in enumerate(shard.texts):
            if not removed[i]:
                left.append(text)
                spans_out.append([])
                continue
            a = int(shard.start[i])
            begin, end = runs_of(gone[a : int(shard.end[i])])
            spans_out.append([{"start": int(x), "end": int(y)} for x, y in zip(begin, end, strict=True)])
            if unit.words:
                words = text.split(b" ")
                left.append(b" ".join(w for w, g in zip(words, gone[a : int(shard.end[i])].tolist(), strict=True) if not g))
            else:
                left.append(np.frombuffer(text, np.uint8)[~gone[a : int(shard.end[i])]].tobytes())
        rows = rows.take(pa.array(shard.order))
        if kept:
            texts = [t.decode("utf-8", "ignore") if removed[i] or old is not None else None for i, (t, old) in enumerate(zip(left, rows["text"].to_pylist(), strict=True))]
            if unit.words:  # a text that loses nothing keeps its white space
                texts = [old if not removed[i] else t for i, (t, old) in enumerate(zip(texts, rows["text"].to_pylist(), strict=True))]
            columns = {f.name: pa.array(texts, f.type) if f.name == "text" else rows[f.name].cast(f.type) for f in schema}
        else:
            columns = {"doc_id": rows["doc_id"].cast(pa.int64()), "n": pa.array(shard.size), "n_removed": pa.array(removed), "spans": pa.array(spans_out, schema.field("spans").type), "kept_sha256": pa.array([hashlib.sha256(x).hexdigest() for x in left], pa.string())}
        return pa.table(columns, schema=schema)

    return run


def remove_repeats(docs: DataFrame, unit: Unit, kept: bool, shard_bytes: int) -> DataFrame:
    """The frame's five steps over docs(doc_id, text, ...).

    kept: rows of docs with what is left of the text (null texts stay null); else (doc_id, n, n_removed,
    spans, kept_sha256), in symbols. Rows that share a document number count as one document's, in order of
    text; a null number counts as the smallest. Empty input gives no rows.
    """
    total = text_bytes(docs)
    shard_bytes = max(shard_bytes, math.isqrt(MESSAGE * total) if total > 1 << 36 else 0)
    shards = max(1, -(-total // shard_bytes))
    held_by = max(1, -(-total // max(HELD_BYTES, 8 * shard_bytes if total > 1 << 36 else 0)))
    dealt = deal(docs, shards)
    by_shard = dealt.groupBy(SHARD)

    def tidy(step: Callable) -> Callable:
        """Functions of one and of two tables are told apart by their signature."""

        def one(rows: pa.Table) -> pa.Table:
            out = step(rows)
            give_back()
            return out

        def two(rows: pa.Table, more: pa.Table) -> pa.Table:
            out = step(rows, more)
            give_back()
            return out

        return two if step.__code__.co_argcount == 2 else one

    ddl = f"bucket int, {SHARD} int, grams binary, counts binary"
    answers = by_shard.applyInArrow(tidy(hold(unit, held_by)), ddl).groupBy("bucket").applyInArrow(tidy(share), ddl)
    sent = by_shard.cogroup(answers.groupBy(SHARD)).applyInArrow(tidy(send(unit, shards)), SENT_DDL)
    found = sent.groupBy("bucket", "part").applyInArrow(tidy(search(unit, shards)), SENT_DDL)
    found = found.groupBy("bucket").applyInArrow(merge(unit), SENT_DDL)
    if kept:
        out = T.StructType([f for f in dealt.schema if f.name != SHARD])
    else:
        out = T.StructType.fromDDL("doc_id long, n long, n_removed long, spans array<struct<start: long, end: long>>, kept_sha256 string")
    from pyspark.sql.pandas.types import to_arrow_schema

    return by_shard.cogroup(found.groupBy(SHARD)).applyInArrow(tidy(settle(unit, kept, to_arrow_schema(out))), out)

