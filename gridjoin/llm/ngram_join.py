"""Exact Jaccard self-join on word shingles by vertical partitioning of the global shingle order.

The order of all shingle hashes is cut into fragments. Fragment tasks count in how many texts each of their shingles
occurs; texts with too few repeated shingles to reach the threshold leave here. The others are ordered rarest shingle
first, and each text's prefix (the shingles of which a partner must hold at least one) names the clusters it can have
links in. Inside a cluster, overlaps are counted fragment by fragment of the cluster's own shingles and summed per pair.
Large clusters are cut into chunks: every chunk meets the cluster's pivot, and only texts that the pivot does not reach
meet the other chunks. No partner is capped and no shingle is dropped, so the components are exact.

Exact copies become one class before any shingle is shipped, and a shingle that a bucket of texts holds often is shipped
once with its count: one text or shingle may make up any share of the rows.
"""

from __future__ import annotations

from collections import defaultdict
from hashlib import blake2b

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gridjoin.llm._common import numbered, parts, picked, place, shingle_sets, stored
from gridjoin.llm.components import components

BUCKET_BYTES = 8 << 20  # texts of a bucket
FRAGMENT_BYTES = 16 << 20  # postings of a fragment
CHUNK = 512  # texts of a cluster's chunk
SALTS = 8  # tasks that the rows of one cluster are dealt to when they meet the cluster's sizes
BAND = 2048  # shingles whose overlaps are counted at once
LOW = np.uint64((1 << 48) - 1)

KEYED = "doc_id long, key binary, bucket long, bytes long"
POSTED = "fragment int, bucket long, tok binary, idx binary, mtok binary, mcount binary, head binary"
COUNTED = "bucket long, fragment int, tok binary, idx binary, df binary, mtok binary, mdf binary, head binary"
SIZED = "cid long, n long, score double, prefix array<long>, tokens binary"
LINKED = "a long, b long, pivot long, chunk int, open boolean"


def text_key(text: str | None) -> bytes | None:
    """Same for texts whose words are the same; null if there is none."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    return blake2b(b" ".join(words), digest_size=16).digest() if words else None


def _keys(batches):
    for batch in batches:
        texts = batch.column("text").to_pylist()
        yield pa.RecordBatch.from_arrays([
            batch.column("doc_id"), pa.array([text_key(t) for t in texts], pa.binary()), batch.column("bucket"),
            pa.array([len((t or "").encode("utf-8", "surrogatepass")) for t in texts], pa.int64()),
        ], ["doc_id", "key", "bucket", "bytes"])


def _pack6(x: np.ndarray) -> bytes:
    return x.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :6].tobytes()


def _unpack6(data: bytes) -> np.ndarray:
    out = np.zeros((len(data) // 6, 8), np.uint8)
    out[:, :6] = np.frombuffer(data, np.uint8).reshape(-1, 6)
    return out.view("<u8").ravel()


def _cut(data: np.ndarray, at: np.ndarray, width: int) -> pa.Array:
    """One binary value for each piece of data between the places at."""
    return pa.Array.from_buffers(pa.binary(), len(at) - 1, [None, pa.py_buffer((at * width).astype(np.int32).tobytes()), pa.py_buffer(data.tobytes() if isinstance(data, np.ndarray) else data)])


def fragment_of(h: np.ndarray, fragments: int) -> np.ndarray:
    """Ranges of the hash order."""
    return (((h >> np.uint64(40)) * np.uint64(fragments)) >> np.uint64(24)).astype(np.int64)


def _token(fragment, low: np.ndarray) -> np.ndarray:
    return (np.asarray(fragment).astype(np.uint64) << np.uint64(48)) ^ low


def _post(words: int, fragments: int):
    """A bucket's texts that stand for a class -> its postings by fragment."""

    def run(key: tuple[pa.Scalar, ...], docs: pa.Table, reps: pa.Table) -> pa.Table:
        bucket = key[0].as_py()
        at = defaultdict(list)
        for i, d in enumerate(docs.column("doc_id").to_pylist()):
            at[d].append(i)
        texts, cids = [], []
        column = docs.column("text")
        for d, k, c in sorted(zip(reps.column("doc_id").to_pylist(), reps.column("key").to_pylist(), reps.column("cid").to_pylist()), key=lambda r: r[2]):
            own = at.get(d, ())
            i = own[0] if len(own) == 1 else next(i for i in own if text_key(column[i].as_py()) == k)
            texts.append(column[i].as_py())
            cids.append(c)
        sets = [s for i in range(0, len(texts), 500) for s in shingle_sets(texts[i : i + 500], words)]
        n = np.fromiter(map(len, sets), np.int64, len(sets))
        h = np.concatenate([*sets, np.zeros(0, np.uint64)])
        idx = np.repeat(np.arange(len(sets), dtype=np.uint32), n)
        order = np.argsort(h, kind="stable")
        h, idx = h[order], idx[order]
        new = np.ones(len(h), bool)
        np.not_equal(h[1:], h[:-1], out=new[1:])
        run_at = np.flatnonzero(new)
        count = np.diff(np.append(run_at, len(h)))
        often = count > 1
        many = np.repeat(often, count)
        single, sidx = h[~many], idx[~many]
        multi, mcount = h[run_at[often]], count[often].astype("<u4")
        frags = np.arange(fragments + 1)
        s_at = np.searchsorted(fragment_of(single, fragments), frags)
        m_at = np.searchsorted(fragment_of(multi, fragments), frags)
        wide = "<u2" if len(sets) <= 65536 else "<u4"
        local = h[many]
        head = [None] * fragments
        head[bucket % fragments] = b"".join([np.array([len(sets), len(local)], "<i8").tobytes(), np.array(cids, "<i8").tobytes(), n.astype("<i8").tobytes(), _token(fragment_of(local, fragments), local & LOW).astype("<u8").tobytes(), idx[many].astype("<u4").tobytes()])
        keep = np.array((np.diff(s_at) > 0) | (np.diff(m_at) > 0) | np.array([x is not None for x in head]))
        out = pa.table({
            "fragment": pa.array(frags[:-1], pa.int32()), "bucket": pa.array([bucket] * fragments, pa.int64()),
            "tok": _cut(_pack6(single & LOW), s_at, 6), "idx": _cut(sidx.astype(wide), s_at, 2 if wide == "<u2" else 4),
            "mtok": _cut(_pack6(multi & LOW), m_at, 6), "mcount": _cut(mcount, m_at, 4), "head": pa.array(head, pa.binary()),
        })
        return out.filter(pa.array(keep))

    return run


def _count(key: tuple[pa.Scalar, ...], rows: pa.Table) -> pa.Table:
    """A fragment's postings -> those of shingles that more than one class holds, back by bucket, with their counts."""
    fragment = key[0].as_py()
    rows = rows.combine_chunks()
    tok = [_unpack6(x) for x in rows.column("tok").to_pylist()]
    mtok = [_unpack6(x) for x in rows.column("mtok").to_pylist()]
    idx = [np.frombuffer(x, "<u2" if len(x) == 2 * len(t) else "<u4").astype(np.uint32) for x, t in zip(rows.column("idx").to_pylist(), tok)]
    mcount = [np.frombuffer(x, "<u4") for x in rows.column("mcount").to_pylist()]
    ns, nm = np.array([len(x) for x in tok]), np.array([len(x) for x in mtok])
    every = np.concatenate(tok + mtok)
    times = np.concatenate([np.ones(ns.sum(), np.int64), *[m.astype(np.int64) for m in mcount]])
    order = np.argsort(every, kind="stable")
    sort = every[order]
    new = np.ones(len(sort), bool)
    np.not_equal(sort[1:], sort[:-1], out=new[1:])
    begin = np.flatnonzero(new)
    df = np.zeros(len(every), np.int64)
    if len(begin):
        df[order] = np.repeat(np.add.reduceat(times[order], begin), np.diff(np.append(begin, len(sort))))
    total = int(ns.sum())
    keep = df[:total] > 1
    s_at = np.concatenate([[0], np.cumsum(keep)])[np.concatenate([[0], np.cumsum(ns)])]
    m_at = np.concatenate([[0], np.cumsum(nm)])
    short = np.minimum(df, 0xFFFFFFFF).astype("<u4")
    out = pa.table({
        "bucket": rows.column("bucket"), "fragment": pa.array([fragment] * rows.num_rows, pa.int32()),
        "tok": _cut(_pack6(every[:total][keep]), s_at, 6), "idx": _cut(np.concatenate([*idx, np.zeros(0, np.uint32)])[keep].astype("<u4"), s_at, 4),
        "df": _cut(short[:total][keep], s_at, 4), "mtok": _cut(_pack6(every[total:]), m_at, 6), "mdf": _cut(short[total:], m_at, 4), "head": rows.column("head"),
    })
    wanted = (np.diff(s_at) > 0) | (np.diff(m_at) > 0) | np.array([x is not None for x in rows.column("head").to_pylist()], bool)
    return out.filter(pa.array(wanted))


def _size(percent: int):
    """A bucket's counted shingles -> each class's size; for classes that can have partners, their shingles and prefix."""

    def run(key: tuple[pa.Scalar, ...], rows: pa.Table) -> pa.Table:
        frag = rows.column("fragment").to_pylist()
        unpack = lambda name, f: [_token(f, _unpack6(x)) for f, x in zip(f, rows.column(name).to_pylist())]
        plain = lambda name, kind: np.concatenate([np.frombuffer(x, kind) for x in rows.column(name).to_pylist()] + [np.zeros(0, kind)])
        tok = np.concatenate([*unpack("tok", frag), np.zeros(0, np.uint64)])
        idx, df = plain("idx", "<u4"), plain("df", "<u4")
        mtok = np.concatenate([*unpack("mtok", frag), np.zeros(0, np.uint64)])
        mdf = plain("mdf", "<u4")
        head = next(x for x in rows.column("head").to_pylist() if x is not None)
        docs, held = np.frombuffer(head, "<i8", 2).tolist()
        cids = np.frombuffer(head, "<i8", docs, 16)
        n = np.frombuffer(head, "<i8", docs, 16 + 8 * docs)
        ltok = np.frombuffer(head, "<u8", held, 16 + 16 * docs)
        lidx = np.frombuffer(head, "<u4", held, 16 + 16 * docs + 8 * held)
        if held:
            order = np.argsort(mtok)
            ldf = mdf[order][np.searchsorted(mtok[order], ltok)]
            tok, idx, df = np.concatenate([tok, ltok]), np.concatenate([idx, lidx]), np.concatenate([df, ldf])
        order = np.lexsort((tok, df, idx))
        tok, idx, df = tok[order], idx[order], df[order]
        at = np.searchsorted(idx, np.arange(docs + 1))
        least = -(-percent * n // 100)
        score, prefix, tokens = np.zeros(docs), [None] * docs, [None] * docs
        for i in range(docs):
            own = tok[at[i] : at[i + 1]]
            spare = len(own) - int(least[i])
            if n[i] and spare >= 0:
                score[i] = np.log(df[at[i] : at[i + 1]]).sum() / n[i]
                prefix[i] = own[: spare + 1].view(np.int64)
                tokens[i] = np.sort(own).tobytes()
        return pa.table({"cid": pa.array(cids, pa.int64()), "n": pa.array(n, pa.int64()), "score": pa.array(score), "prefix": pa.array(prefix, pa.list_(pa.int64())), "tokens": pa.array(tokens, pa.binary())})

    return run


def overlaps(left: list[np.ndarray], right: list[np.ndarray]) -> np.ndarray:
    """Common shingles of every left and right set: partial counts for each band of shingles, summed per pair."""
    out = np.zeros((len(left), len(right)), np.float32)
    a, b = np.concatenate([*left, np.zeros(0, np.uint64)]), np.concatenate([*right, np.zeros(0, np.uint64)])
    ai, bi = np.repeat(np.arange(len(left)), [len(x) for x in left]), np.repeat(np.arange(len(right)), [len(x) for x in right])
    both = np.intersect1d(a, b)
    for x, i in ((a, ai), (b, bi)):
        x.setflags(write=True)
    if not len(both):
        return out
    ap, bp = np.minimum(np.searchsorted(both, a), len(both) - 1), np.minimum(np.searchsorted(both, b), len(both) - 1)
    ka, kb = both[ap] == a, both[bp] == b
    ap, ai, bp, bi = ap[ka], ai[ka], bp[kb], bi[kb]
    oa, ob = np.argsort(ap, kind="stable"), np.argsort(bp, kind="stable")
    ap, ai, bp, bi = ap[oa], ai[oa], bp[ob], bi[ob]
    for at in range(0, len(both), BAND):
        sa, sb = slice(*np.searchsorted(ap, (at, at + BAND))), slice(*np.searchsorted(bp, (at, at + BAND)))
        width = min(BAND, len(both) - at)
        x, y = np.zeros((len(left), width), np.float32), np.zeros((len(right), width), np.float32)
        x[ai[sa], ap[sa] - at] = 1
        y[bi[sb], bp[sb] - at] = 1
        out += x @ y.T
    return out


class _Union:
    def __init__(self, n: int):
        self.up = list(range(n))

    def find(self, x: int) -> int:
        while self.up[x] != x:
            self.up[x] = self.up[self.up[x]]
            x = self.up[x]
        return x

    def join(self, x: int, y: int) -> None:
        self.up[self.find(x)] = self.find(y)


def _similar(count: np.ndarray, nl: np.ndarray, nr: np.ndarray, percent: int) -> np.ndarray:
    count = count.astype(np.int64)
    return 100 * count >= percent * (nl[:, None] + nr[None, :] - count)


def _load(rows: pa.Table) -> tuple[list, np.ndarray, list]:
    return rows.column("cid").to_pylist(), np.array(rows.column("n").to_pylist(), np.int64), [np.frombuffer(x, np.uint64) for x in rows.column("tokens").to_pylist()]


def _links_in_chunk(percent: int):
    """Links of a chunk that connect its texts; texts not connected with the pivot are marked open."""

    def run(key: tuple[pa.Scalar, ...], rows: pa.Table) -> pa.Table:
        pivot, chunk = key[0].as_py(), key[1].as_py()
        cids, n, sets = _load(rows)
        own = _Union(len(cids))
        p = cids.index(pivot)
        for j in np.flatnonzero(_similar(overlaps([sets[p]], sets), n[[p]], n, percent)[0]).tolist():
            own.join(j, p)
        rest = [j for j in range(len(cids)) if own.find(j) != own.find(p)]
        if rest:
            hit = _similar(overlaps([sets[j] for j in rest], sets), n[rest], n, percent)
            for i, j in zip(*(x.tolist() for x in np.nonzero(hit))):
                own.join(rest[i], j)
        root = own.find(p)
        links = [(cids[j], cids[own.find(j)], False) for j in range(len(cids)) if own.find(j) != j]
        links += [(cids[j], cids[j], True) for j in range(len(cids)) if own.find(j) != root]
        a, b, opened = zip(*links) if links else ((), (), ())
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64()), "pivot": pa.array([pivot] * len(a), pa.int64()), "chunk": pa.array([chunk] * len(a), pa.int32()), "open": pa.array(opened, pa.bool_())})

    return run


def _links_between(percent: int):
    """Links of a block of open texts with another chunk."""

    def run(key: tuple[pa.Scalar, ...], rows: pa.Table) -> pa.Table:
        side = np.array(rows.column("opened").to_pylist(), bool)
        cids, n, sets = _load(rows)
        left, right = np.flatnonzero(side), np.flatnonzero(~side)
        a, b = [], []
        if len(left) and len(right):
            own = _Union(len(cids))
            hit = _similar(overlaps([sets[i] for i in left], [sets[j] for j in right]), n[left], n[right], percent)
            for i, j in zip(*(x.tolist() for x in np.nonzero(hit))):
                x, y = int(left[i]), int(right[j])
                if own.find(x) != own.find(y):
                    own.join(x, y)
                    a.append(cids[x])
                    b.append(cids[y])
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    return run


def _salted(rows: DataFrame, clusters: DataFrame) -> DataFrame:
    """rows(pivot, cid, ...) joined with one row for each pivot; a pivot's rows are dealt to SALTS tasks, its own row is copied."""
    salt = F.pmod(F.xxhash64("cid", F.lit(4)), F.lit(SALTS)).cast("int")
    copies = clusters.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return rows.withColumn("salt", salt).join(copies, ["pivot", "salt"]).drop("salt")


def _linked(docs: DataFrame, words: int, percent: int) -> tuple[DataFrame, DataFrame]:
    """(doc_id, key of the text) for each row, and for each distinct text its key, smallest doc_id, root, size and component."""
    docs = picked(docs, doc_id="long", text="string")
    spread = 1 << 30
    named = docs.withColumn("bucket", F.pmod(F.xxhash64("doc_id", F.length("text")), F.lit(spread)))
    keyed = stored(named.mapInArrow(_keys, KEYED))
    total, count = keyed.agg(F.coalesce(F.sum("bytes"), F.lit(0)), F.count("*")).first()
    buckets = max(parts(total, BUCKET_BYTES), parts(count, 20_000))
    fragments = min(1 << 20, parts(total * 4 // 3, FRAGMENT_BYTES, 8))
    classes = stored(keyed.where("key is not null").groupBy("key").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "bucket")).alias("r")).select("key", "r.doc_id", (F.col("r.bucket") % buckets).alias("bucket")).withColumn("cid", F.monotonically_increasing_id()))
    posted = named.withColumn("bucket", F.col("bucket") % buckets).groupBy("bucket").cogroup(classes.groupBy("bucket")).applyInArrow(_post(words, fragments), POSTED)
    counted = posted.groupBy("fragment").applyInArrow(_count, COUNTED)
    sized = stored(counted.groupBy("bucket").applyInArrow(_size(percent), SIZED))

    post = sized.where("prefix is not null").select("cid", "score", F.explode("prefix").alias("tok"))
    pivots = post.groupBy("tok").agg(F.max(F.struct("score", "cid")).alias("top"), F.count("*").alias("m")).where("m > 1").select("tok", F.col("top.cid").alias("pivot"))
    near = stored(post.join(pivots, "tok").where("cid <> pivot").select("pivot", "cid").distinct())

    chunks = near.groupBy("pivot").agg(F.ceil(F.count("*") / F.lit(CHUNK)).cast("int").alias("chunks"))
    members = _salted(near, chunks).withColumn("chunk", F.pmod(F.xxhash64("cid"), F.col("chunks")).cast("int"))
    tokens = sized.where("prefix is not null").select("cid", "n", "tokens")
    heads = chunks.select("pivot", F.col("pivot").alias("cid"), "chunks", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)).alias("chunk"))
    inside = members.unionByName(heads).join(tokens, "cid").select("pivot", "chunk", "cid", "n", "tokens")
    first = stored(inside.groupBy("pivot", "chunk").applyInArrow(_links_in_chunk(percent), LINKED))

    opened = _salted(first.where("open").select("pivot", F.col("a").alias("cid"), "chunk"), chunks.where("chunks > 1"))
    blocks = opened.groupBy("pivot").agg(F.ceil(F.count("*") / F.lit(CHUNK)).cast("int").alias("blocks"))
    left = _salted(opened, blocks).withColumn("block", F.pmod(F.xxhash64("cid", F.lit(1)), F.col("blocks")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1))).where("other <> chunk").select("pivot", "block", F.col("other").alias("chunk"), "cid", F.lit(True).alias("opened"))
    right = _salted(members, blocks).select("pivot", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("block"), "chunk", "cid", F.lit(False).alias("opened"))
    across = left.unionByName(right).join(tokens, "cid").groupBy("pivot", "block", "chunk").applyInArrow(_links_between(percent), "a long, b long")

    roots = components(first.where("not open").select("a", "b").unionByName(across))
    known = classes.select("key", "cid", "doc_id").join(sized.select("cid", "n"), "cid", "left").join(roots, F.col("cid") == F.col("node"), "left").withColumn("root", F.coalesce("root", "cid"))
    least = known.groupBy("root").agg(F.min("doc_id").alias("component_id"))
    return keyed, known.join(least, "root").select("key", "doc_id", "root", "n", "component_id")


def ngram_jaccard_components(docs: DataFrame, words: int = 5, percent: int = 80) -> DataFrame:
    """docs(doc_id, text, ...) -> one row for each row: doc_id, n_shingles, component_id.

    Words are the runs of bytes other than space and the controls 9 to 13, A-Z lower-cased. A text's set holds its
    distinct shingles of `words` words, or with fewer words the whole sequence; without words (or null) it is empty, links
    with nothing, n_shingles is 0 and component_id the row's own doc_id. Two texts link when their intersection has at
    least `percent` hundredths of their union; component_id is the smallest doc_id reachable by links (null ids are never
    the smallest unless all are). Repeated rows and repeated ids stay, each row with its own text's values; other columns
    are ignored. An empty table gives no rows. Shingles compare by 48 bits of a hash and their fragment.
    """
    keyed, named = _linked(docs, words, percent)
    named = named.select("key", "n", "component_id")
    return keyed.select("doc_id", "key").join(named, "key", "left").select("doc_id", F.coalesce("n", F.lit(0)).alias("n_shingles"), F.when(F.col("key").isNull(), F.col("doc_id")).otherwise(F.col("component_id")).alias("component_id"))


def _with_key(at: int):
    def run(batches):
        for batch in batches:
            keys = pa.array([text_key(t) for t in batch.column(at).to_pylist()], pa.binary())
            yield pa.RecordBatch.from_arrays([*batch.columns, keys], [*batch.schema.names, "key"])

    return run


def without_near_duplicates(docs: DataFrame, words: int = 5, percent: int = 80) -> DataFrame:
    """The rows of docs, all columns, with one row left of each group of linked texts: one of its smallest doc_id.

    Rows are told apart by id and text: rows that repeat an id with texts that are not linked all stay, rows without an id count
    as the greatest ids, and rows without words stay. Of rows of one id and the same words one stays.
    """
    keyed, named = _linked(docs, words, percent)
    won = named.groupBy("root").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "key")).alias("w")).select(F.col("w.key").alias("won_key"), F.col("w.doc_id").alias("won_id"))
    won = stored(won)
    flat, doc = numbered(docs), place(docs, "doc_id")
    marked = flat.mapInArrow(_with_key(docs.columns.index("text")), T.StructType([*flat.schema.fields, T.StructField("key", T.BinaryType())]))
    same = (F.col("key") == F.col("won_key")) & F.col(doc).cast("long").eqNullSafe(F.col("won_id"))
    out = marked.where("key is not null").join(won, same, "left_semi")
    if keyed.join(won, (F.col("key") == F.col("won_key")) & F.col("doc_id").eqNullSafe(F.col("won_id")), "left_semi").groupBy("key", "doc_id").count().where("count > 1").limit(1).count():
        out = out.dropDuplicates(["key", doc])
    return out.unionByName(marked.where("key is null")).drop("key").toDF(*docs.columns)
