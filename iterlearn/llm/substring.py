"""Substring deduplication with prefix-partitioned suffix trees over words.

A window is ``window`` consecutive words (split at the six ASCII white-space bytes). A window is a
repeat if its word sequence also starts in a document with a smaller id; every word that a repeat
covers is removed, judged on the input.

1. Pruning without loss. Each window owns the least of its hashed ``gram``-word prefixes of
   suffixes (its anchor); equal windows own equal anchors. An aggregation finds the anchors that
   occur in two documents; all other suffixes are in no deep node with two documents.
2. Partitioning by prefixes of variable length. Suffixes below a repeated anchor are keyed by that
   short prefix and packed into groups of about ``group_words`` words; where more than ``hot`` words
   lie below one anchor, its suffixes are keyed by the full ``window`` words instead (128 bits of the
   words themselves), where a group is one node; nodes are combined to their least document in the
   task that spells them out, travel in packed rows, and meet in memory-sized groups. They go back to that document only; every other document that holds
   a hot suffix knows it for a repeat by not being told, so no row is made per copy of a node.
3. Each group sorts its suffixes, takes the common prefix lengths of neighbours - the suffix tree
   in array form - and reports, for every internal node at least ``window`` words deep, the
   suffixes of documents other than the least one.

Hashes only choose anchors and groups: suffixes travel as their words, and a group compares words.
Anchors reach the second scan as bitmaps, if these are under ``sketch_bytes`` each (checked by
count), else by a join on (document, anchor); a false hit of a bitmap costs time and changes nothing.

Edge cases: null text has no words; a null id has no order, so such a row is neither source nor
target and keeps all its words; rows that repeat an id are kept apart by a hash of their text;
texts shorter than the window keep all; an empty table gives no rows.
"""

from __future__ import annotations

import gc

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import blocks, discard, materialize, ship_package, text_bytes, worker

_BITS = 32_768  # bits in a row of Spark's bitmap aggregate


def _words(column):
    """Words of an Arrow text column: ``(words per text, flat word array)``; null has none."""
    import numpy as np
    import pyarrow as pa
    import pyarrow.compute as pc

    lists = pc.ascii_split_whitespace(pc.fill_null(column.cast(pa.large_string()), ""))
    fine = pc.greater(pc.binary_length(lists.values), 0)
    ends = np.concatenate(([0], np.cumsum(fine.to_numpy(zero_copy_only=False))))[np.asarray(lists.offsets)]
    return np.diff(ends), lists.values.filter(fine)


def _anchors(sizes, words, window: int, gram: int):
    """Runs of windows that share an anchor, over the words of several texts in a row.

    Returns ``(run anchor, run start, run end, run text)``; a run covers the window starts ``start..end-1``.
    """
    import numpy as np
    import pyarrow as pa
    from xxhash import xxh64_intdigest

    u = np.uint64
    n = len(words) - window + 1
    z = np.zeros(0, np.int64)
    if n <= 0:
        return z.astype(u), z, z, z
    kinds = words.dictionary_encode()
    h = np.fromiter(map(xxh64_intdigest, kinds.dictionary.cast(pa.large_binary()).to_pylist()), u, len(kinds.dictionary))[kinds.indices.to_numpy()]
    first = np.concatenate(([0], np.cumsum(sizes)))
    g = np.zeros(len(h) - gram + 1, u)
    for i in range(gram):
        g = g * u(0xD6E8FEB86659FD93) + h[i : i + len(g)]
    g ^= g >> u(32)
    g *= u(0x94D049BB133111EB)
    g ^= g >> u(29)
    span, step, least = window - gram + 1, 1, g
    while step * 2 <= span:
        least = np.minimum(least[:-step], least[step:])
        step *= 2
    least = np.minimum(least[:n], least[span - step : span - step + n])
    text = np.repeat(np.arange(len(sizes)), sizes)[:n]
    at = np.flatnonzero(np.arange(n) + window <= first[text + 1])
    if not len(at):
        return z.astype(u), z, z, z
    key, own = least[at], text[at]
    begin = np.flatnonzero(np.concatenate(([True], (key[1:] != key[:-1]) | (own[1:] != own[:-1]))))
    stop = np.append(begin[1:], len(at))
    return key[begin], at[begin], at[stop - 1] + 1, own[begin]


def _read(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    text = F.col(text_col).cast("string")
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), text.alias("text"), F.xxhash64(text).alias("th"))


def _bitmap(anchors: DataFrame, bits: int):
    """Bitmap of the upper bits of anchors, built by Spark's aggregate: ``bits / 8`` bytes, whatever the data."""
    import numpy as np

    slot = F.shiftrightunsigned("m", 64 - (bits.bit_length() - 1))
    table = anchors.select(F.floor(slot / _BITS).cast("long").alias("row"), F.pmod(slot, F.lit(_BITS)).alias("bit")).groupBy("row").agg(F.bitmap_construct_agg("bit").alias("bits"))
    out = np.zeros(bits // 8, np.uint8)
    for r in table.toLocalIterator():
        out[r.row * _BITS // 8 : (r.row + 1) * _BITS // 8] = np.frombuffer(bytes(r.bits), np.uint8)
    return anchors.sparkSession.sparkContext.broadcast(out)


def repeated_spans(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = 13, gram: int = 6, group_words: int = 400_000, hot: int = 80_000, sketch_bytes: int = 32 << 20) -> DataFrame:
    """``(doc_id, th, spans)``: spans of window starts ``[begin, end)`` that are repeats; only documents that have any."""
    import numpy as np

    spark = docs.sparkSession
    ship_package(spark)
    rows = _read(docs, id_col, text_col).where("doc_id is not null and text is not null")

    def anchors(batches):
        import pyarrow as pa

        for whole in batches:
            ids = whole.column(0).to_numpy()
            done = 0
            for batch in blocks(whole, 4 << 20):
                key, begin, end, own = _anchors(*_words(batch.column(1)), window, gram)
                yield pa.RecordBatch.from_arrays([pa.array(key.view(np.int64)), pa.array(ids[done + own]), pa.array(end - begin + (window - 1))], names=["m", "doc_id", "words"])
                done += batch.num_rows

    seen = rows.select("doc_id", "text").mapInArrow(worker(anchors), "m long, doc_id long, words long")
    shared = seen.groupBy("m").agg(F.min("doc_id").alias("a"), F.max("doc_id").alias("b"), F.sum("words").alias("words")).where("a < b").select("m", "words")
    shared = materialize(shared, "anchors")
    free_shuffles(spark)
    many = F.col("words") > hot
    count, total, crowded = shared.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.when(~many, F.col("words"))), F.lit(0)), F.coalesce(F.sum(F.when(many, F.col("words"))), F.lit(0))).first()
    bits = 1 << max(15, int(count * 16 - 1).bit_length()) if count else 1 << 15
    groups, deep_groups = max(1, -(-int(total) // group_words)), max(1, -(-int(crowded) // group_words))
    if bits // 8 <= sketch_bytes:
        filt, held, extra = _bitmap(shared, bits), _bitmap(shared.where(many), bits) if crowded else None, None
        source = rows.select("doc_id", "text", "th")
    else:
        filt = held = None
        pairs = seen.select("m", "doc_id").distinct().join(shared.select("m", many.alias("hot")), "m").groupBy("doc_id").agg(F.collect_set(F.struct("m", "hot")).alias("ms"))  # bounded by the length of a document
        source = rows.join(pairs, "doc_id").select("doc_id", "text", "th", "ms")
        extra = "ms"
    shift = np.uint64(64 - (bits.bit_length() - 1))

    def suffixes(batches):
        """One row per run below a repeated anchor, with its words; a hot anchor has group -1."""
        import pyarrow as pa
        import pyarrow.compute as pc

        def marked(sketch, key):
            slot = key >> shift
            return sketch.value[slot >> np.uint64(3)] >> (slot & np.uint64(7)).astype(np.uint8) & 1 == 1

        for whole in batches:
            ids, th, done = whole.column(0).to_numpy(), whole.column(2).to_numpy(), 0
            for batch in blocks(whole, 4 << 20):
                sizes, words = _words(batch.column(1))
                key, begin, end, own = _anchors(sizes, words, window, gram)
                crowd = np.zeros(len(key), bool)
                if extra:
                    hit = np.zeros(len(key), bool)
                    edge = np.searchsorted(own, np.arange(batch.num_rows + 1))
                    for d, ms in enumerate(batch.column(3).to_pylist()):
                        mine = key[edge[d] : edge[d + 1]].view(np.int64)
                        hit[edge[d] : edge[d + 1]] = np.isin(mine, [x["m"] for x in ms])
                        crowd[edge[d] : edge[d + 1]] = np.isin(mine, [x["m"] for x in ms if x["hot"]])
                else:
                    hit = marked(filt, key)
                    crowd = marked(held, key) if held else crowd
                k = np.flatnonzero(hit)
                key, begin, end, own, crowd = key[k], begin[k], end[k] + (window - 1), own[k], crowd[k]
                joined = pc.binary_join(pa.ListArray.from_arrays(pa.array([0, len(words)], pa.int32()), words.cast(pa.string())), " ")[0].as_buffer() if len(k) else b""
                place = np.concatenate(([0], np.cumsum(pc.binary_length(words).to_numpy() + 1)))
                view = memoryview(joined)
                texts = pa.array([bytes(view[a:b]) for a, b in zip(place[begin].tolist(), (place[end] - 1).tolist(), strict=True)], pa.binary())
                group = np.where(crowd, -1, (key % np.uint64(groups)).astype(np.int64))
                first = np.cumsum(sizes) - sizes
                yield pa.RecordBatch.from_arrays([pa.array(group), pa.array(ids[done + own]), pa.array(th[done + own]), pa.array((begin - first[own]).astype(np.int32)), pa.array((end - begin).astype(np.int32)), texts], names=["group", "doc_id", "th", "pos", "n", "words"])
                done += batch.num_rows

    runs = source.mapInArrow(worker(suffixes), "group long, doc_id long, th long, pos int, n int, words binary")

    def tree(tab):
        import pyarrow as pa

        found = [pa.array(x) for x in _deep(tab["doc_id"].to_numpy(), tab["th"].to_numpy(), tab["pos"].to_numpy(), tab["n"].to_numpy(), tab["words"], window)]
        return pa.table(found, names=["doc_id", "th", "begin", "end"])

    def nodes(batches):
        """Windows of hot runs as packed rows: (group of nodes, their 128-bit keys in order, the least document of each)."""
        import pyarrow as pa

        keys, docs, held = [], [], 0

        def flush():
            key, doc = _least(np.concatenate(keys), np.concatenate(docs))
            group = (key[:, 0] % np.uint64(deep_groups)).astype(np.int64)
            order = np.argsort(group, kind="stable")
            edge = np.flatnonzero(np.diff(group[order], prepend=-1))
            parts = [(key[k].tobytes(), doc[k].tobytes()) for k in np.split(order, edge[1:])] if len(order) else []
            return pa.RecordBatch.from_arrays([pa.array(group[order][edge]), *(pa.array([x[c] for x in parts], pa.binary()) for c in (0, 1))], names=["group", "keys", "docs"])

        for batch in batches:
            for doc, run in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                for found in _digests(run, window):
                    keys.append(np.frombuffer(b"".join(found), np.uint64).reshape(-1, 2))
                    docs.append(np.full(len(found), doc))
                    held += len(found)
                if held >= 1 << 18:
                    yield flush()
                    keys, docs, held = [], [], 0
        if held:
            yield flush()

    def first_of(tab):
        """The nodes of a group by the document they start in first: (document, their keys)."""
        import pyarrow as pa

        key = np.frombuffer(b"".join(tab["keys"].to_pylist()), np.uint64).reshape(-1, 2)
        key, doc = _least(key, np.frombuffer(b"".join(tab["docs"].to_pylist()), np.int64))
        order = np.argsort(doc, kind="stable")
        edge = np.flatnonzero(np.diff(doc[order], prepend=doc[order[0]] - 1))
        return pa.table({"least": pa.array(doc[order][edge]), "keys": pa.array([key[k].tobytes() for k in np.split(order, edge[1:])], pa.binary())})

    def later(batches):
        """The windows of a document's hot runs that start in a document before it: all but those it is the least one of."""
        import pyarrow as pa

        for batch in batches:
            for doc, th, held, firsts in zip(*(batch.column(k).to_pylist() for k in range(4)), strict=True):
                own, begin, end = {part[k : k + 16] for part in firsts or () for k in range(0, len(part), 16)}, [], []
                for run in held:
                    at = run["pos"]
                    for keys in _digests(run["words"], window):
                        edge = np.flatnonzero(np.diff(np.fromiter((w not in own for w in keys), np.int8, len(keys)), prepend=0, append=0))
                        begin += (at + edge[::2]).tolist()
                        end += (at + edge[1::2]).tolist()
                        at += len(keys)
                begin, end = _merged(begin, end)
                yield pa.RecordBatch.from_arrays([pa.array([x] * len(begin), pa.int64()) for x in (doc, th)] + [pa.array(x, pa.int32()) for x in (begin, end)], names=["doc_id", "th", "begin", "end"])

    if crowded:
        runs = materialize(runs, "suffixes")
        free_shuffles(spark)
    spans = runs.where("group >= 0").groupBy("group").applyInArrow(tree, "doc_id long, th long, begin int, end int")
    spans = materialize(spans, "spans")
    if crowded:
        deep = runs.where("group < 0")
        once = deep.groupBy("words").agg(F.min("doc_id").alias("doc_id"))  # equal runs meet before their windows are spelt out
        packed = once.select("doc_id", "words").mapInArrow(worker(nodes), "group long, keys binary, docs binary")
        firsts = packed.groupBy("group").applyInArrow(first_of, "least long, keys binary").groupBy("least").agg(F.collect_list("keys").alias("firsts"))  # this and the next list are bounded by the length of a document
        per = deep.groupBy("doc_id", "th").agg(F.collect_list(F.struct("pos", "words")).alias("held"))
        again = per.join(firsts, F.col("doc_id") == F.col("least"), "left").select("doc_id", "th", "held", "firsts").mapInArrow(worker(later), "doc_id long, th long, begin int, end int")
        spans = spans.unionByName(materialize(again, "spans"))
        discard(runs)
    discard(shared)
    del runs
    free_shuffles(spark)
    return spans.groupBy("doc_id", "th").agg(F.collect_list(F.struct("begin", "end")).alias("spans"))  # bounded by the length of a document


def _least(key, doc):
    """Distinct rows of two 64-bit words, in order, and the least document of each."""
    import numpy as np

    order = np.lexsort((doc, key[:, 1], key[:, 0]))
    key, doc = key[order], doc[order]
    new = np.concatenate(([True], (key[1:] != key[:-1]).any(axis=1))) if len(key) else np.zeros(0, bool)
    return key[new], doc[new]


def _merged(begin: list[int], end: list[int]) -> tuple[list[int], list[int]]:
    """Spans in order, those that meet joined."""
    out: list[list[int]] = []
    for a, b in sorted(zip(begin, end, strict=True)):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [a for a, _ in out], [b for _, b in out]


def _digests(run: bytes, window: int, step: int = 1 << 15):
    """128 bits of the words of every window of a run, in lists of at most ``step``."""
    import numpy as np
    from xxhash import xxh3_128_digest

    ends = np.cumsum(np.fromiter(map(len, run.split(b" ")), np.int64) + 1)
    starts = np.concatenate(([0], ends[:-window])).tolist()
    ends = (ends[window - 1 :] - 1).tolist()
    for at in range(0, len(starts), step):
        yield [xxh3_128_digest(run[a:b]) for a, b in zip(starts[at : at + step], ends[at : at + step], strict=True)]


def _deep(ids, th, pos, lengths, texts, window: int):
    """Suffixes below nodes at least ``window`` words deep, but for those of the node's least document, as runs of starts.

    ``texts`` holds the words of each run, ``lengths`` their number; words are compared as they are (numbered inside the group).
    """
    import numpy as np
    import pyarrow as pa
    import pyarrow.compute as pc

    none = np.zeros(0, np.int64)
    lengths = lengths.astype(np.int64)
    starts = lengths - window + 1
    flat = pc.split_pattern(texts.combine_chunks().cast(pa.large_binary()), b" ").values.dictionary_encode().indices.to_numpy()
    offset = np.cumsum(lengths) - lengths
    row = np.repeat(np.arange(len(starts), dtype=np.int32), starts)
    within = (np.arange(len(row)) - np.repeat(np.cumsum(starts) - starts, starts)).astype(np.int32)
    at = offset[row] + within
    if not len(at):
        return none, none, none.astype(np.int32), none.astype(np.int32)
    # lexicographic order of the suffixes cut at the window: rank words, then pairs of ranks, doubling the depth
    rank = flat.astype(np.int64)
    depth = 1
    base = int(rank.max()) + 2
    while depth < window:
        step = min(depth, window - depth)
        pair = rank * base
        pair[: len(rank) - step] += rank[step:] + 1
        _, rank = np.unique(pair, return_inverse=True)
        base, depth = int(rank.max()) + 2, depth + step
    leaf = rank[at]
    order = np.argsort(leaf, kind="stable")
    leaf = leaf[order]
    edge = np.flatnonzero(np.concatenate(([True], leaf[1:] != leaf[:-1])))  # common prefix of neighbours below the window: a new node
    least = np.minimum.reduceat(ids[row[order]], edge)
    low = np.empty(len(at), np.int64)
    low[order] = np.repeat(least, np.diff(np.append(edge, len(at))))
    hit = np.flatnonzero(ids[row] > low)
    if not len(hit):
        return none, none, none.astype(np.int32), none.astype(np.int32)
    r, w = row[hit], within[hit]
    first = np.flatnonzero(np.concatenate(([True], (r[1:] != r[:-1]) | (w[1:] != w[:-1] + 1))))
    last = np.append(first[1:], len(hit)) - 1
    r0 = r[first]
    return ids[r0], th[r0], (pos[r0] + w[first]).astype(np.int32), (pos[r0] + w[last] + 1).astype(np.int32)


def free_shuffles(spark) -> None:
    """Let Spark drop shuffle files that no plan can read again (a written table has replaced them)."""
    gc.collect()
    spark._jvm.System.gc()


def _cut(text: bytes, spans, window: int) -> tuple[str | None, int, int]:
    """``(kept, words, removed)`` of one text; ``kept`` is None where nothing goes."""
    import numpy as np

    words = text.split()
    if not spans:
        return None, len(words), 0
    edge = np.zeros(len(words) + 1, np.int64)
    for x in spans:
        edge[x["begin"]] += 1
        edge[min(x["end"] + window - 1, len(words))] -= 1
    stay = np.flatnonzero(np.cumsum(edge[:-1]) == 0)
    return b" ".join([words[i] for i in stay.tolist()]).decode(), len(words), len(words) - len(stay)


def without_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = 13, **kw) -> DataFrame:
    """``(doc_id, text, kept, n_words, n_removed)`` per row: ``kept`` is null where nothing goes, else the words left, joined by one space."""
    spans = materialize(repeated_spans(docs, id_col, text_col, window, **kw), "spans")
    free_shuffles(docs.sparkSession)
    joined = _read(docs, id_col, text_col).join(spans, ["doc_id", "th"], "left").select("doc_id", "text", "spans")

    def cut(batches):
        import pyarrow as pa

        for whole in batches:
            for batch in blocks(whole, 8 << 20):
                done = [_cut(t, s, window) for t, s in zip(text_bytes(batch.column(1)), batch.column(2).to_pylist(), strict=True)]
                kept, n, gone = zip(*done, strict=True) if done else ((), (), ())
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1).cast(pa.string()), pa.array(kept, pa.string()), pa.array(n, pa.int64()), pa.array(gone, pa.int64())], names=["doc_id", "text", "kept", "n_words", "n_removed"])

    return joined.mapInArrow(worker(cut), "doc_id long, text string, kept string, n_words long, n_removed long")


def rewrite(docs: DataFrame, window: int = 13, **kw) -> DataFrame:
    """``docs`` with repeated words gone from ``text`` (and ``n_chars`` counted anew); untouched texts, and all rows, stay."""
    spans = materialize(repeated_spans(docs, "doc_id", "text", window, **kw), "spans")
    free_shuffles(docs.sparkSession)
    names, at = list(docs.columns), docs.columns.index("text")
    row = docs.select(F.struct(*docs.columns).alias("row")).select("row", F.col("row.doc_id").cast("long").alias("doc_id"), F.xxhash64(F.col("row.text").cast("string")).alias("th"))
    joined = row.join(spans, ["doc_id", "th"], "left").select(*(F.col("row").getField(n).alias(f"c{k}") for k, n in enumerate(names)), "spans")

    def cut(batches):
        import pyarrow as pa

        for whole in batches:
            for batch in blocks(whole, 8 << 20, at):
                old = batch.column(at).to_pylist()
                marks = batch.column(batch.num_columns - 1).to_pylist()
                new = [_cut(t.encode(), s, window)[0] if s else t for t, s in zip(old, marks, strict=True)]
                columns = list(batch.columns[:-1])
                columns[at] = pa.array(new, columns[at].type)
                yield pa.RecordBatch.from_arrays(columns, names=names)

    out = joined.mapInArrow(worker(cut), docs.schema)
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else out
