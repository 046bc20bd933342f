"""Near-duplicates: chosen-path set similarity join over minwise tokens, links confirmed on full sets."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from segdedup.llm.common import Powers, checkpointed, connected_components, mix, window_hashes, word_hashes

_SHINGLE = Powers(0xE7037ED1A0B428DB)
#: Text bytes whose sets a task holds at once.
GATHER_BYTES = 3 << 20
#: Rows that a task compares at least, by sketches and by full sets.
SKETCHES_PER_FILE, SETS_PER_FILE = 20_000, 2_000
#: Documents, and shingles of documents, in a block of a node that is compared block by block.
BLOCK_DOCS, BLOCK_SHINGLES = 1024, 2_000_000
#: Ids (8 bytes each) of rows to drop up to which they are sent to all tasks; more are joined by shuffle.
MOST_IDS = 1_000_000


@dataclass(frozen=True)
class JoinSpec:
    """shingle: words; links: 100 * intersection >= percent * union.

    A document is embedded by ``coordinates`` minwise tokens. ``trees`` independent trees start
    from one coordinate each, so a pair of similarity s is missed at the root of all with
    probability (1 - s) ** trees. Nodes over ``leaf`` documents branch again by coordinates that
    the path chooses, 100 / percent of them on average, so that a pair at the threshold is
    expected in one node of each level. Down to ``depth`` all nodes branch; there those still
    larger meet in blocks of ``leaf``, drawn anew in each tree, which joins groups of copies.
    From there only nodes of many components branch on, a tenth more often, down to ``deepest``
    (``deeper_leaves``), which costs less on dense data and loses links; the others, and what is
    larger even then, are compared as a whole (``links_in_large``): by default all of them.
    ``slack``: standard deviations that the share of equal tokens may fall below the threshold
    before a pair is not confirmed.
    """

    shingle: int = 5
    percent: int = 80
    coordinates: int = 64
    trees: int = 10
    leaf: int = 256
    depth: int = 4
    deepest: int = 4
    slack: float = 4.3
    seed: int = 7

    @property
    def least_equal(self) -> int:
        s = self.percent / 100
        return max(1, int(np.floor(self.coordinates * s - self.slack * np.sqrt(self.coordinates * s * (1 - s)))))


def shingle_set(data: bytes, shingle: int) -> np.ndarray:
    """Sorted distinct 64-bit ids of a text's word shingles, A-Z lower-cased.

    Fewer words than a shingle: the whole sequence is one; no words: the empty set.
    """
    words = word_hashes(data.lower())
    if len(words) == 0:
        return words
    if len(words) < shingle:
        return mix(window_hashes(words, len(words), _SHINGLE) + np.uint64(len(words)))
    return np.unique(window_hashes(words, shingle, _SHINGLE))


def _rows(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple]:
    for batch in batches:
        for doc_id, text in zip(batch.column("doc_id").to_pylist(), batch.column("text")):
            yield doc_id, (text.as_py() or "").encode()


def _groups(rows: Iterator[tuple]) -> Iterator[list[tuple]]:
    held, total = [], 0
    for row in rows:
        held.append(row)
        total += len(row[1])
        if total >= GATHER_BYTES or len(held) >= 1024:
            yield held
            held, total = [], 0
    if held:
        yield held


def sketches(docs: DataFrame, spec: JoinSpec) -> DataFrame:
    """(doc_id, tag, n_shingles, set_id, tokens, sketch) of every row, from its whole text.

    tag tells texts apart, set_id sets; tokens are 4 bytes, the sketch one byte per coordinate.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        odd = mix(np.arange(1, spec.coordinates + 1, dtype=np.uint64) + np.uint64(spec.seed << 32)) | np.uint64(1)
        for group in _groups(_rows(batches)):
            sets = [shingle_set(data, spec.shingle) for _, data in group]
            sizes = np.array([len(s) for s in sets])
            full = np.flatnonzero(sizes)
            tokens = np.zeros((len(group), spec.coordinates), np.uint32)
            ids = [b""] * len(group)
            if len(full):
                every = np.concatenate(sets)
                starts = np.cumsum(np.append(0, sizes[full][:-1]))
                with np.errstate(over="ignore"):
                    for j, factor in enumerate(odd):
                        tokens[full, j] = np.minimum.reduceat(((every * factor) >> np.uint64(32)).astype(np.uint32), starts)
                for i in full:
                    ids[i] = hashlib.blake2b(sets[i].tobytes(), digest_size=16).digest()
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array([d for d, _ in group], pa.int64()),
                    pa.array([hashlib.blake2b(t, digest_size=8).digest() for _, t in group], pa.binary()),
                    pa.array(sizes.astype(np.int64)),
                    pa.array(ids, pa.binary()),
                    pa.array([r.astype("<u4").tobytes() for r in tokens], pa.binary()),
                    pa.array([(r & 255).astype(np.uint8).tobytes() for r in tokens], pa.binary()),
                ],
                names=["doc_id", "tag", "n_shingles", "set_id", "tokens", "sketch"],
            )

    plain = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    return plain.mapInArrow(run, "doc_id long, tag binary, n_shingles long, set_id binary, tokens binary, sketch binary")


def _token(tokens, at):
    return F.substring(tokens, at * 4 + 1, F.lit(4))


def _branched(large: DataFrame, spec: JoinSpec, *carried: str, branches: float = 1.0) -> DataFrame:
    """The children of nodes: (doc, tokens, *carried, node); the path chooses the coordinates, the same ones for all documents of a node."""
    share = int(1000 * (branches * 100 / spec.percent - 1))
    more = (F.pmod(F.xxhash64("node", F.lit("more")), F.lit(1000)) < share).cast("int")
    branch = large.withColumn("turn", F.explode(F.sequence(F.lit(0), more)))
    place = F.pmod(F.xxhash64("node", "turn"), F.lit(spec.coordinates)).cast("int")
    return branch.select("doc", "tokens", *carried, F.xxhash64("node", "turn", _token(F.col("tokens"), place)).alias("node"))


def deeper_leaves(nodes: DataFrame, spec: JoinSpec) -> tuple[DataFrame, DataFrame | None]:
    """(leaf, doc, component) and (node, doc): what large nodes with several components come to.

    nodes: (node, doc, tokens, component). A node of one component has nothing left to link and
    goes; small ones are leaves. Where at most a quarter of the documents is outside the node's
    largest component, comparing these with all costs less than branching. The others branch on.
    The second frame has the documents of nodes to compare as a whole, or is None.
    """
    done = rest = None
    last = max(spec.depth, spec.deepest)
    for level in range(spec.depth, last + 1):
        parts = nodes.groupBy("node", "component").agg(F.count("*").alias("docs"))
        sizes = parts.groupBy("node").agg(F.sum("docs").alias("size"), F.max("docs").alias("main")).where("size > main")
        sized = checkpointed(nodes.join(sizes, "node"))
        small = F.col("size") <= spec.leaf
        leaf = sized.where(small).select(F.col("node").alias("leaf"), "doc", "component")
        done = leaf if done is None else done.unionByName(leaf)
        whole = F.lit(True) if level == last else 4 * (F.col("size") - F.col("main")) <= F.col("size")
        own = sized.where(~small & whole).select("node", "doc").distinct()
        rest = own if rest is None else rest.unionByName(own)
        large = sized.where(~small & ~whole).select("node", "doc", "tokens", "component")
        if level == last or large.isEmpty():
            break
        nodes = _branched(large, spec, "component", branches=1.1)
    return done, None if rest.isEmpty() else rest


def leaves(classes: DataFrame, spec: JoinSpec, rows: int) -> tuple[DataFrame, DataFrame | None]:
    """(leaf, doc, sketch): the documents of every node that is small enough to compare, and blocks of the others.

    The second frame has (node, doc) of these others, or is None. rows: about how many classes there are.
    """
    start = [F.xxhash64(F.lit(spec.seed), F.lit(t), _token(F.col("tokens"), F.lit(t % spec.coordinates))) for t in range(spec.trees)]
    nodes = classes.select("doc", F.explode(F.array(*start)).alias("node"))
    done = rest = None
    for level in range(spec.depth + 1):
        sizes = nodes.groupBy("node").agg(F.count("*").alias("size")).where("size > 1")
        sized = checkpointed(nodes.join(sizes, "node"), rows * spec.trees)
        small = sized.where(F.col("size") <= spec.leaf).select(F.col("node").alias("leaf"), "doc")
        large = sized.where(F.col("size") > spec.leaf)
        done = small if done is None else done.unionByName(small)
        if large.isEmpty():
            break
        if level == spec.depth:
            block = F.pmod(F.xxhash64("doc", "node"), F.ceil(F.col("size") / spec.leaf))
            done = done.unionByName(large.select(F.xxhash64("node", block).alias("leaf"), "doc"))
            rest = large.select("node", "doc").distinct()
            break
        # the tokens join the rows of large nodes once and then go along
        large = large.join(classes.select("doc", "tokens"), "doc") if level == 0 else large
        nodes = _branched(large, spec)
    return done.join(classes.select("doc", "sketch"), "doc"), rest


def _near_in_groups(starts: np.ndarray, sketch: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row pairs (a < b) within groups of consecutive rows with enough equal bytes, and their number."""
    ends = np.append(starts[1:], len(sketch))
    sizes = ends - starts
    found = [np.zeros((3, 0), np.int64)]

    def judge(a: np.ndarray, b: np.ndarray) -> None:
        for i in range(0, len(a), 1 << 16):
            x, y = a[i : i + (1 << 16)], b[i : i + (1 << 16)]
            equal = (sketch[x] == sketch[y]).sum(axis=1)
            near = equal >= least
            found.append(np.stack([x[near], y[near], equal[near]]))

    for m in np.unique(sizes[sizes > 1]):
        own = starts[sizes == m]
        if m <= 64:
            b, a = np.tril_indices(m, -1)
            judge((own[:, None] + a).ravel(), (own[:, None] + b).ravel())
        else:
            for start in own:
                for b in range(1, m):
                    judge(np.arange(start, start + b), np.full(b, start + b))
    return tuple(np.concatenate(found, axis=1))


def _in_leaves(batches: Iterator[pa.RecordBatch], function) -> Iterator[pa.RecordBatch]:
    """The function's batches over the rows of whole leaves; rows come sorted by leaf, then document.

    A leaf holds at most ``spec.leaf`` documents or about so many, so a call gets a batch of
    rows and no more than a leaf besides.
    """

    def told(parts: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = [p for p in parts if p.num_rows]
        if parts:
            whole = pa.Table.from_batches(parts).combine_chunks()
            leaf, doc = whole["leaf"].to_numpy(), whole["doc"].to_numpy()
            # a document that two branches bring into a leaf counts once
            whole = whole.filter(pa.array(np.append(True, (leaf[1:] != leaf[:-1]) | (doc[1:] != doc[:-1]))))
            leaf = whole["leaf"].to_numpy()
            starts = np.flatnonzero(np.append(True, leaf[1:] != leaf[:-1]))
            sketch = np.frombuffer(b"".join(whole["sketch"].to_pylist()), np.uint8).reshape(len(leaf), -1) if "sketch" in whole.column_names else None
            yield from function(whole, starts, sketch)

    held: list[pa.RecordBatch] = []
    for batch in batches:
        if batch.num_rows:
            leaf = batch.column("leaf").to_numpy()
            cut = int(np.flatnonzero(leaf == leaf[-1])[0])
            held.append(batch.slice(0, cut))
            if cut or leaf[0] != (held[0]["leaf"][0].as_py() if held[0].num_rows else leaf[0]):
                yield from told(held)
                held = []
            held.append(batch.slice(cut))
    yield from told(held)


def best_partners(members: DataFrame, spec: JoinSpec) -> DataFrame:
    """(a, b, equal), a < b: in each leaf a document's earlier one with most equal tokens, if enough."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def best(rows: pa.Table, starts: np.ndarray, sketch: np.ndarray) -> Iterator[pa.RecordBatch]:
            a, b, equal = _near_in_groups(starts, sketch, spec.least_equal)
            order = np.lexsort((a, -equal, b))
            a, b, equal = a[order], b[order], equal[order]
            first = np.flatnonzero(np.append(True, b[1:] != b[:-1])) if len(b) else b
            doc, leaf = rows["doc"].to_numpy(), rows["leaf"].to_numpy()
            yield pa.RecordBatch.from_arrays([pa.array(x[first].astype(np.int64)) for x in (leaf[b], doc[a], doc[b], equal)], names=["leaf", "a", "b", "equal"])

        return _in_leaves(batches, best)

    return members.repartition("leaf").sortWithinPartitions("leaf", "doc").mapInArrow(run, "leaf long, a long, b long, equal long")


def open_members(members: DataFrame, spec: JoinSpec) -> DataFrame:
    """The rows of (leaf, doc, sketch, component) near enough to one of another component in their leaf."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def still(rows: pa.Table, starts: np.ndarray, sketch: np.ndarray) -> Iterator[pa.RecordBatch]:
            a, b, _ = _near_in_groups(starts, sketch, spec.least_equal)
            component = rows["component"].to_numpy()
            apart = component[a] != component[b]
            yield from rows.take(pa.array(np.unique(np.concatenate([a[apart], b[apart]])))).to_batches()

        return _in_leaves(batches, still)

    ordered = members.select("leaf", "doc", "sketch", "component").repartition("leaf").sortWithinPartitions("leaf", "doc")
    return ordered.mapInArrow(run, "leaf long, doc long, sketch binary, component long")


def links_in_leaves(members: DataFrame, spec: JoinSpec) -> DataFrame:
    """(a, b): links between components in (leaf, doc, sketch, component, packed), by full shingle sets.

    All near enough pairs of different components in a leaf are compared, best first, but for
    those that links found before have joined: so a leaf gives fewer links than it has documents.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        expand = zstandard.ZstdDecompressor().decompress

        def linked(rows: pa.Table, starts: np.ndarray, sketch: np.ndarray) -> Iterator[pa.RecordBatch]:
            a, b, equal = _near_in_groups(starts, sketch, spec.least_equal)
            component, doc, packed = rows["component"].to_numpy(), rows["doc"].to_numpy(), rows["packed"]
            apart = component[a] != component[b]
            order = np.lexsort((b[apart], a[apart], -equal[apart]))
            group = np.searchsorted(starts, a[apart][order], "right")
            sets: dict[int, np.ndarray] = {}
            root: dict[tuple, tuple] = {}
            out: list[tuple[int, int]] = []

            def find(x: tuple) -> tuple:
                while (up := root.get(x, x)) != x:
                    root[x] = root.get(up, up)
                    x = up
                return x

            for g in np.unique(group):
                sets.clear()
                for x, y in zip(a[apart][order][group == g].tolist(), b[apart][order][group == g].tolist()):
                    one, two = find((g, int(component[x]))), find((g, int(component[y])))
                    if one == two:
                        continue
                    for i in (x, y):
                        if i not in sets:
                            sets[i] = shingle_set(expand(packed[i].as_py()), spec.shingle)
                    if alike(sets[x], sets[y], spec.percent):
                        root[max(one, two)] = min(one, two)
                        out.append((int(doc[x]), int(doc[y])))
            columns = list(zip(*out)) or [(), ()]
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names=["a", "b"])

        return _in_leaves(batches, linked)

    ordered = members.select("leaf", "doc", "sketch", "component", "packed").repartition("leaf").sortWithinPartitions("leaf", "doc")
    return ordered.mapInArrow(run, "a long, b long")


def block_pairs(large: DataFrame) -> DataFrame:
    """(leaf, doc, component, asks): (node, doc, component, n_shingles) dealt to pairs of blocks.

    Documents of a node's largest component need not meet one another. They form blocks that
    answer; the others form blocks that ask, and each of these meets itself and every other
    block. So every two documents of different components meet, and a node of one component
    sends no row.
    """
    parts = large.groupBy("node", "component").agg(F.count("*").alias("docs"), F.sum("n_shingles").alias("shingles"))
    need = lambda docs, shingles: F.ceil(F.greatest(docs / BLOCK_DOCS, shingles / BLOCK_SHINGLES))
    main = F.max(F.struct("docs", F.col("component").alias("main"), "shingles")).alias("m")
    nodes = parts.groupBy("node").agg(main, F.sum("docs").alias("docs"), F.sum("shingles").alias("shingles")).where("docs > m.docs")
    n_answer = need(F.col("m.docs"), F.col("m.shingles"))
    n_ask = need(F.col("docs") - F.col("m.docs"), F.col("shingles") - F.col("m.shingles"))
    nodes = nodes.select("node", "m.main", n_answer.alias("n_answer"), n_ask.alias("n_ask"))
    rows = large.join(nodes, "node").withColumn("ask", F.col("component") != F.col("main"))
    own = F.pmod(F.xxhash64("doc", "node"), F.when(F.col("ask"), F.col("n_ask")).otherwise(F.col("n_answer")))
    rows = rows.withColumn("own", own)
    asked = F.transform(F.sequence(F.lit(0).cast("long"), F.col("n_ask") - 1), lambda i: F.struct(F.least(i, F.col("own")).alias("one"), F.greatest(i, F.col("own")).alias("two"), F.lit(True).alias("both"), (i >= F.col("own")).alias("asks")))
    answered = F.transform(F.sequence(F.lit(0).cast("long"), F.col("n_answer") - 1), lambda i: F.struct(F.col("own").alias("one"), i.alias("two"), F.lit(False).alias("both"), F.lit(True).alias("asks")))
    answers = F.transform(F.sequence(F.lit(0).cast("long"), F.col("n_ask") - 1), lambda i: F.struct(i.alias("one"), F.col("own").alias("two"), F.lit(False).alias("both"), F.lit(False).alias("asks")))
    dealt = rows.select("node", "doc", "component", F.explode(F.when(F.col("ask"), F.concat(asked, answered)).otherwise(answers)).alias("p"))
    return dealt.select(F.xxhash64("node", "p.one", "p.two", "p.both").alias("leaf"), "doc", "component", "p.asks")


def links_in_large(members: DataFrame, spec: JoinSpec) -> DataFrame:
    """(a, b): links between components in (leaf, doc, component, asks, packed), exact.

    In a leaf every document that asks is compared with all others by full sets; of its links
    those are left out that earlier ones already join.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        expand = zstandard.ZstdDecompressor().decompress

        def linked(rows: pa.Table, starts: np.ndarray, _) -> Iterator[pa.RecordBatch]:
            out: list[tuple[int, int]] = []
            for lo, hi in zip(starts, np.append(starts[1:], rows.num_rows)):
                part = rows.slice(lo, hi - lo)
                doc, asks = part["doc"].to_numpy(), part["asks"].to_numpy(zero_copy_only=False)
                _, label = np.unique(part["component"].to_numpy(), return_inverse=True)
                sets = [shingle_set(expand(p.as_py()), spec.shingle) for p in part["packed"]]
                sizes = np.array([len(s) for s in sets])
                _, ids = np.unique(np.concatenate(sets), return_inverse=True)
                begin = np.cumsum(np.append(0, sizes[:-1]))
                mark = np.zeros(ids.max() + 1, np.int32)
                if asks.all():
                    answers, at, first = np.arange(len(doc)), ids, begin
                else:
                    answers = np.flatnonzero(~asks)
                    at = ids[np.repeat(~asks, sizes)]
                    first = np.cumsum(np.append(0, sizes[answers][:-1]))
                for x in np.flatnonzero(asks):
                    apart = label[answers] != label[x]
                    if not apart.any():
                        continue
                    own = ids[begin[x] : begin[x] + sizes[x]]
                    mark[own] = 1
                    both = np.add.reduceat(mark[at], first)
                    mark[own] = 0
                    link = apart & (100 * both >= spec.percent * (sizes[x] + sizes[answers] - both))
                    for y in answers[link]:
                        if label[x] != label[y]:
                            label[label == label[y]] = label[x]
                            out.append((int(doc[x]), int(doc[y])))
            columns = list(zip(*out)) or [(), ()]
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names=["a", "b"])

        return _in_leaves(batches, linked)

    ordered = members.select("leaf", "doc", "component", "asks", "packed").repartition("leaf").sortWithinPartitions("leaf", "doc")
    return ordered.mapInArrow(run, "a long, b long")


def alike(one: np.ndarray, two: np.ndarray, percent: int) -> bool:
    both = len(np.intersect1d(one, two, assume_unique=True))
    return 100 * both >= percent * (len(one) + len(two) - both)


def confirmed(pairs: DataFrame, texts: DataFrame, spec: JoinSpec) -> DataFrame:
    """The pairs that are links, by the full shingle sets of both texts: (a, b)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        expand = zstandard.ZstdDecompressor().decompress
        held: dict[int, np.ndarray] = {}

        def get(doc: int, packed) -> np.ndarray:
            if doc not in held:
                if len(held) >= 16:
                    held.pop(next(iter(held)))
                held[doc] = shingle_set(expand(packed.as_py()), spec.shingle)
            return held[doc]

        for batch in batches:
            good = []
            for a, b, x, y in zip(batch.column("a").to_pylist(), batch.column("b").to_pylist(), batch.column("text_a"), batch.column("text_b")):
                good.append(alike(get(a, x), get(b, y), spec.percent))
            yield pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b")], names=["a", "b"]).filter(pa.array(good, pa.bool_()))

    left = texts.select(F.col("doc").alias("a"), F.col("packed").alias("text_a"))
    right = texts.select(F.col("doc").alias("b"), F.col("packed").alias("text_b"))
    return pairs.join(left, "a").join(right, "b").select("a", "b", "text_a", "text_b").mapInArrow(run, "a long, b long")


def _squeezed(docs: DataFrame) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        squeeze = zstandard.ZstdCompressor(level=3).compress
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                data = [(t.as_py() or "").encode() for t in part.column("text")]
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id"), pa.array([hashlib.blake2b(t, digest_size=8).digest() for t in data], pa.binary()), pa.array([squeeze(t) for t in data], pa.binary())],
                    names=["doc_id", "tag", "packed"],
                )

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, "doc_id long, tag binary, packed binary")


def near_duplicates(docs: DataFrame, spec: JoinSpec = JoinSpec()) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept): components of documents whose sets are alike.

    1. Documents of equal sets form a class, represented by its smallest id, and count once.
    2. Classes meet in the leaves of the trees (``leaves``); all pairs of a leaf are compared
       by their sketches. First each document is confirmed with its best partner only, on full
       sets, which joins most of a group of copies at the cost of a pair per copy.
    3. In leaves that still hold near enough documents of different components, those documents'
       full sets are compared exhaustively, leaving out only pairs that links already join.
       So no candidate is given up, and a leaf hands on fewer links than it has documents.
    4. Nodes that stayed large and hold many components branch on (``deeper_leaves``); their
       leaves are compared as in step 3. In nodes of few components, or that are large even
       then, documents of different components are compared by full sets, each block against
       every other (``block_pairs``).

    component_id is the smallest doc_id reachable by links; kept: it is the document itself.

    Defined results: null and empty texts have the empty set and link with nothing; rows that
    repeat a doc_id are one document, with the text of the smallest digest; rows without a
    doc_id link with nothing and are kept, with null component; an empty table gives no rows;
    other columns are ignored.
    """
    seen = checkpointed(sketches(docs, spec))
    named = seen.where("doc_id is not null")
    n, distinct = named.agg(F.count("*"), F.count_distinct("doc_id")).first()
    if n != distinct:
        named = checkpointed(named.groupBy("doc_id").agg(F.min(F.struct("tag", "n_shingles", "set_id", "tokens", "sketch")).alias("r")).select("doc_id", "r.*"))
    full = named.where("n_shingles > 0")
    classes = checkpointed(full.groupBy("set_id").agg(F.min("doc_id").alias("doc"), F.min_by(F.struct("tag", "n_shingles", "tokens", "sketch"), "doc_id").alias("r")).select("set_id", "doc", "r.*"))
    members, large = leaves(classes.drop("set_id"), spec, n)
    members = checkpointed(members, n * spec.trees)

    # first each document's best partner of all leaves
    first = checkpointed(best_partners(members, spec), n * spec.trees, SKETCHES_PER_FILE)
    members = checkpointed(members.join(first.select("leaf").distinct(), "leaf", "left_semi"), n * spec.trees)
    asked = members.select("doc").distinct()
    asked = asked if large is None else asked.union(large.select("doc")).distinct()
    wanted = classes.join(asked, "doc", "left_semi").select("doc", F.col("tag").alias("own"))
    packed = _squeezed(docs)
    texts = packed.join(wanted.hint("shuffle_hash"), (packed["doc_id"] == wanted["doc"]) & (packed["tag"] == wanted["own"])).select("doc", "packed")
    texts = checkpointed(texts.dropDuplicates(["doc"]) if n != distinct else texts)
    pairs = first.groupBy("b").agg(F.max_by("a", F.struct("equal", -F.col("a"))).alias("a"))
    links = checkpointed(confirmed(pairs, texts, spec))
    components = connected_components(links, n)
    # then whatever is near enough and not yet in one component, inside the leaves
    labelled = members.join(components.withColumnRenamed("vertex", "doc"), "doc", "left").withColumn("component", F.coalesce("component", "doc"))
    rest = checkpointed(open_members(labelled, spec), n * spec.trees, SKETCHES_PER_FILE)
    more = checkpointed(links_in_leaves(rest.join(texts, "doc"), spec), rest.count(), SETS_PER_FILE)
    if not more.isEmpty():
        links = links.unionByName(more)
        components = connected_components(links, n)
    if large is not None:
        label = lambda df: df.join(components.withColumnRenamed("vertex", "doc"), "doc", "left").withColumn("component", F.coalesce("component", "doc"))
        deep, large = deeper_leaves(label(large.join(classes.select("doc", "tokens"), "doc")), spec)
        rest = checkpointed(open_members(deep.join(classes.select("doc", "sketch"), "doc"), spec))
        more = checkpointed(links_in_leaves(rest.join(texts, "doc"), spec), rest.count(), SETS_PER_FILE)
        if not more.isEmpty():
            links = links.unionByName(more)
            components = connected_components(links, n)
    if large is not None:
        met = checkpointed(block_pairs(label(large.join(classes.select("doc", "n_shingles"), "doc"))), n)
        if not met.isEmpty():
            links = links.unionByName(checkpointed(links_in_large(met.join(texts, "doc"), spec), met.count(), SETS_PER_FILE))
            components = connected_components(links, n)
    classed = classes.select("set_id", "doc").join(components.withColumnRenamed("vertex", "doc"), "doc", "left")
    classed = classed.select("set_id", F.coalesce("component", "doc").alias("component_id"))
    # a hot class has many rows on the left, one on the right: AQE splits it
    result = named.select("doc_id", "n_shingles", "set_id").join(classed, "set_id", "left").select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))
    result = result.withColumn("kept", F.col("doc_id") == F.col("component_id"))
    return result.unionByName(seen.where("doc_id is null").select("doc_id", "n_shingles", F.lit(None).cast("long").alias("component_id"), F.lit(True).alias("kept")))


def one_of_each(docs: DataFrame, spec: JoinSpec = JoinSpec()) -> DataFrame:
    """The rows of the documents that ``near_duplicates`` keeps, all columns unchanged.

    Of rows that repeat a doc_id one stays; rows without a doc_id all stay.
    """
    gone = checkpointed(near_duplicates(docs, spec).where("not kept").select(F.col("doc_id").alias("__gone")))
    gone = F.broadcast(gone) if gone.count() <= MOST_IDS else gone
    left = docs.join(gone, docs["doc_id"].cast("long") == gone["__gone"], "left_anti")
    n, distinct = docs.where("doc_id is not null").agg(F.count("*"), F.count_distinct("doc_id")).first()
    if n == distinct:
        return left
    named = left.where("doc_id is not null").dropDuplicates(["doc_id"])
    return named.unionByName(left.where("doc_id is null"))
