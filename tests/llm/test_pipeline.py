"""The pipeline's stages, each on what the one before kept, against plain versions of them."""

import collections
import math
import re

import corpus_pipeline
from hierdiv.llm import decontam, langid, secrets
from hierdiv.llm.common import stored
from pyspark.sql import functions as F

D = "/root/testdata/sf0.001"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def plain_normal(text: str) -> bytes:
    """Lower-case letters with single spaces, as bytes, from the bytes one by one."""
    out, raw = [32], (text or "").encode()
    for k, b in enumerate(raw):
        if 65 <= b <= 90:
            b += 32
        elif b < 128 and not 97 <= b <= 122:
            b = 32
        elif k and raw[k - 1] == 0xC3 and 0x80 <= b <= 0x9E:
            b += 32
        if not (b == 32 and out[-1] == 32):
            out.append(b)
    return bytes(out)


def plain_languages(rows, sample) -> set:
    """Ids that the first stage keeps, by counts in dictionaries and recursion-free sums over orders."""
    counts = {}
    for name, texts in sample.items():
        c = counts[name] = collections.defaultdict(collections.Counter)
        for t in texts:
            data = plain_normal(t)
            for i, b in enumerate(data):
                for o in range(min(langid.ORDER, i) + 1):
                    c[data[i - o : i]][b] += 1
    kept = set()
    for r in rows:
        text = r["text"]
        if not any(ch.isalpha() for ch in text or ""):
            continue
        data, bits = plain_normal(text), []
        for c in counts.values():
            total = 0.0
            for i in range(1, len(data)):
                for o in range(min(langid.ORDER, i), -1, -1):
                    seen = c.get(data[i - o : i])
                    if not seen:
                        continue
                    n, d = sum(seen.values()), len(seen)
                    if data[i] in seen:
                        total += math.log2((n + d) / seen[data[i]])
                        break
                    total += math.log2((n + d) / d)
                else:
                    total += 8
            bits.append(total)
        share = min(1, langid.SCORE_BYTES / max(1, len(data) - 1))
        if 1 / sum(2 ** -((b - min(bits)) * share) for b in bits) >= 0.3:
            kept.add(r["doc_id"])
    return kept


def plain_near_duplicates(rows) -> set:
    sets = {}
    for r in rows:
        w = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), r["text"] or ""))
        sets[r["doc_id"]] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()
    group = {i: i for i in sets}
    for a in sorted(sets):
        for b in sorted(sets):
            if b < a and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
                x, y = group[a], group[b]
                group = {k: min(x, y) if g in (x, y) else g for k, g in group.items()}
    return {i for i, g in group.items() if i == g}


def plain_decontaminated(rows, items) -> set:
    """Least edit distance to any substring, for documents that share any four words with an item."""
    plain = lambda t: "".join(map(chr, decontam.normal_text(t or "").tolist()))
    runs = lambda t: {tuple(w[k : k + 3]) for w in [t.split()] for k in range(len(w) - 2)}
    kept, folded = set(), [plain(t) for t in items]
    for r in rows:
        text, held = plain(r["text"]), False
        mine = runs(text)
        for item in folded:
            budget = min(len(item) // decontam.CHARS_PER_EDIT, len(item) // decontam.Q - 1)
            if held or item in text:
                held = True
                break
            if mine & runs(item):
                row = [0] * (len(text) + 1)
                for a in item:
                    fresh = [row[0] + 1]
                    for j, b in enumerate(text):
                        fresh.append(min(row[j] + (a != b), row[j + 1] + 1, fresh[j] + 1))
                    row = fresh
                held = min(row) <= budget
        if not held:
            kept.add(r["doc_id"])
    return kept


def plain_mix(rows) -> dict:
    """id -> copies: the queue in one list, sorted by finish time, cut at the budget."""
    import hashlib

    size = {r["doc_id"]: len(WORD.findall(r["text"] or "")) for r in rows}
    per = collections.defaultdict(list)
    for r in rows:
        per[r["source"]].append(r["doc_id"])
    names = sorted(per, key=lambda s: (s is None, s or ""))
    whole = {s: sum(size[i] for i in per[s]) for s in names}
    weight = {s: (5, 2, 1)[k % 3] for k, s in enumerate(names)}
    target, free, left = {}, set(names), sum(whole.values())
    while True:
        level = left / sum(weight[s] for s in free)
        full = [s for s in free if level * weight[s] > 3 * whole[s]]
        if not full:
            break
        for s in full:
            target[s], left = 3 * whole[s], left - 3 * whole[s]
            free.discard(s)
    target |= {s: level * weight[s] for s in free}
    key = lambda i: hashlib.md5(f"{i}|mix".encode()).hexdigest()
    queue = []
    for s in names:
        at = 0
        for lap in range(3):
            for i in sorted(per[s], key=lambda i: (key(i), i)):
                at += size[i]
                if size[i]:
                    queue.append((at / target[s], s is None, s or "", key(i), i, lap))
    copies, spent = collections.Counter(), 0
    for *_, i, _ in sorted(queue):
        spent += size[i]
        if spent > sum(whole.values()):
            break
        copies[i] += 1
    return dict(copies)


def test_stages(spark):
    docs = start = spark.read.parquet(f"{D}/documents.parquet")
    kept = {}
    for name, stage in corpus_pipeline.STAGES:
        before, docs = docs, stored(stage(spark, docs, D), name)
        kept[name] = (before.collect(), docs.collect())
        if name != "mix":
            assert docs.columns == start.columns
    ids = lambda rows: {r["doc_id"] for r in rows}
    sample, trees = {}, langid.FrozenTrees
    try:
        langid.FrozenTrees = lambda texts, order: sample.update(texts) or trees(texts, order)
        langid.train(start)
    finally:
        langid.FrozenTrees = trees
    before, after = kept["language"]
    short = [r for r in before if len(r["text"] or "") < 4000]
    assert ids(after) & ids(short) == plain_languages(short, sample)
    before, after = kept["near_duplicates"]
    assert ids(after) == plain_near_duplicates(before) and len(after) == len(ids(after))
    before, after = kept["decontaminate"]
    short = [r for r in before if len(r["text"] or "") < 6000]
    items = [r["text"] for r in spark.read.parquet(f"{D}/benchmark.parquet").collect()]
    assert ids(after) & ids(short) == plain_decontaminated(short, items)
    before, after = kept["redact"]
    texts = {r["doc_id"]: r["text"] for r in after}
    for r in before:
        spans, out, at = sorted(secrets.base_spans(r["text"] or "") + secrets.confirmed_spans(r["text"] or "")), "", 0
        for a, k, b in spans:
            if a >= at:
                out += r["text"][at:a] + f"[{secrets.KINDS[k]}]"
            at = max(at, b)
        assert texts[r["doc_id"]] == out + (r["text"] or "")[at:]
    before, after = kept["mix"]
    assert {r["doc_id"]: r["copies"] for r in after} == plain_mix(before)


def test_empty(spark):
    docs = spark.read.parquet(f"{D}/documents.parquet").limit(0)
    for name, stage in corpus_pipeline.STAGES:
        docs = stored(stage(spark, docs, D), name)
    assert docs.count() == 0


def test_clashing_columns_nulls_and_repeats(spark):
    """Every working name as a column of the input, null values in every column, repeated rows and ids."""
    words = lambda k, n: " ".join(f"the word{(7 * i + k) % 97} of" for i in range(n))
    rows = [(i, words(i, 20 + i), "en" if i % 2 else "fr", f"s{i % 3}" if i % 5 else None, 1) for i in range(30)]
    rows += [rows[3], rows[3], (3, words(40, 9), "en", "s1", 2), (None, words(50, 30), None, None, None), (31, None, None, None, None), (32, "", "en", "s1", 0), (33, "x" * 200_000, "en", "s2", 5)]
    names = "size source_size target copies taken _doc _gone _key _several _node _mix_doc_id _mix_source _mix_size h n f1 f2 rep lane bits pivot x p component _hash _row _rank _share _other _slice _lap _finish _total _of_source _ahead"
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").withColumns({c: F.lit("kept") for c in names.split()})
    for name, stage in corpus_pipeline.STAGES:
        before, docs = docs, stored(stage(spark, docs, D), name)
        assert docs.columns[: len(before.columns)] == before.columns
        assert docs.where("size <> 'kept' OR `_doc` <> 'kept'").isEmpty()
        assert not docs.isEmpty(), name
    assert {"_size", "_copies", "_source_size", "_target", "_taken"} <= set(docs.columns) and docs.where("`_copies` < 1").isEmpty()
    got = collections.Counter((r["doc_id"], r["text"]) for r in docs.collect())
    assert set(got.values()) == {1}


def test_executors_hold_little_memory_of_python_tasks(spark, monkeypatch):
    """Stored tables go through Python in small batches, and a kernel returns what it freed when its task ends."""
    import pyarrow as pa

    from hierdiv.llm import common, jaccard

    def sizes(batches):
        yield from (pa.RecordBatch.from_arrays([pa.array([b.num_rows]), pa.array([b.nbytes])], ["n", "bytes"]) for b in batches)

    texts = spark.range(4000, numPartitions=1).selectExpr("repeat(CAST(id % 10 AS STRING), 4000) AS text")
    got = common.stored(texts.mapInArrow(sizes, "n long, bytes long"), "sizes").collect()
    assert sum(r["n"] for r in got) == 4000 and max(r["bytes"] for r in got) < 2 * common.BATCH_BYTES
    assert spark.conf.get("spark.sql.execution.arrow.maxBytesPerBatch", None) is None
    ends = []
    monkeypatch.setattr(common, "returned", lambda: ends.append(1))
    assert list(common.returning(iter)([1, 2])) == [1, 2] and ends == [1]
    kernels = (jaccard._sign, jaccard._passing, jaccard._verify, jaccard._across, secrets._redact)
    assert all(list(kernel(iter([]))) == [] for kernel in kernels) and len(ends) == 6
