"""Simulated users: Naive Bayes and k nearest neighbours, five-fold, as plans over counts and pairs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from depviews.contingency import View


def fold(key: Column, folds: int = 5) -> Column:
    """A fold that other engines compute alike."""
    return (F.pmod(F.pmod(key.cast("long"), F.lit(1000003)) * 7919, F.lit(104729)) % folds).cast("int")


def _bayes(bt: DataFrame, views: list[View], cards: dict[str, int]) -> tuple[DataFrame, DataFrame]:
    """Log likelihoods (held, dim, code, t, ll) and log priors (held, t, lp) with fold `held` left out."""
    dims = sorted({c for v in views for c in v})
    cell = F.array(*[F.struct(F.lit(c).alias("dim"), F.col(c).alias("code")) for c in dims])
    counts = bt.select("fold", "t", F.explode(cell).alias("x")).groupBy("fold", "x.dim", "x.code", "t").agg(F.count(F.lit(1)).alias("n"))
    prior = bt.groupBy("fold", "t").agg(F.count(F.lit(1)).alias("n"))
    folds = prior.select(F.col("fold").alias("held")).distinct()
    train_prior = prior.join(F.broadcast(folds)).groupBy("held", "t").agg(F.sum(F.when(F.col("fold") != F.col("held"), F.col("n")).otherwise(0)).alias("nt"))
    total = train_prior.groupBy("held").agg(F.sum("nt").alias("total"), F.count(F.lit(1)).alias("classes"))
    train_prior = train_prior.join(total, "held").select("held", "t", "nt", F.ln((F.col("nt") + 1) / (F.col("total") + F.col("classes"))).alias("lp"))
    train = counts.join(F.broadcast(folds)).groupBy("held", "dim", "code", "t").agg(F.sum(F.when(F.col("fold") != F.col("held"), F.col("n")).otherwise(0)).alias("n"))
    card = F.create_map(*[x for c in dims for x in (F.lit(c), F.lit(cards[c]))])
    codes = train.select("held", "dim", "code").distinct()
    grid = codes.join(F.broadcast(train_prior), "held").join(train, ["held", "dim", "code", "t"], "left")
    model = grid.select("held", "dim", "code", "t", F.ln((F.coalesce("n", F.lit(0)) + 1) / (F.col("nt") + F.element_at(card, F.col("dim")))).alias("ll"))
    return model, train_prior.select("held", "t", "lp")


def naive_bayes_cv(bt: DataFrame, views: list[View], cards: dict[str, int]) -> DataFrame:
    """view, id, t, predicted. Expects id, fold, dimension codes and t; add-one smoothing; ties to the smaller class.

    Counts per fold are taken in one scan; a fold's model is all counts minus its own.
    """
    model, prior = _bayes(bt, views, cards)
    seen = F.array(*[F.struct(F.lit(i).alias("view"), F.lit(c).alias("dim"), F.col(c).alias("code")) for i, v in enumerate(views) for c in v])
    rows = bt.select("id", "fold", F.col("t").alias("truth"), F.explode(seen).alias("x")).select("id", "truth", F.col("fold").alias("held"), "x.*")
    scored = rows.join(F.broadcast(model), ["held", "dim", "code"]).groupBy("view", "id", "truth", "held", "t").agg(F.sum("ll").alias("ll"))
    scored = scored.join(F.broadcast(prior), ["held", "t"])
    best = scored.groupBy("view", "id", "truth").agg(F.max_by("t", F.struct(F.round(F.col("ll") + F.col("lp"), 9), -F.col("t"))).alias("predicted"))
    return best.select("view", "id", F.col("truth").alias("t"), "predicted")


def naive_bayes_counts(bt: DataFrame, views: list[View], cards: dict[str, int]) -> DataFrame:
    """view, t, predicted, n: the predictions of naive_bayes_cv over all rows, counted. Expects fold, dimension codes and t.

    Rows of one fold with the same codes are predicted once, so the work after one counting scan follows the cells of the views.
    """
    model, prior = _bayes(bt, views, cards)
    cells = F.array(*[F.struct(F.lit(i).alias("view"), F.array(*[F.struct(F.lit(c).alias("dim"), F.col(c).alias("code")) for c in v]).alias("cell")) for i, v in enumerate(views)])
    real = bt.select("fold", "t", F.explode(cells).alias("x")).groupBy("x.view", "x.cell", F.col("fold").alias("held"), F.col("t").alias("truth")).agg(F.count(F.lit(1)).alias("n"))
    rows = real.select("view", "cell", "held").distinct().withColumn("x", F.explode("cell")).select("view", "cell", "held", "x.dim", "x.code")
    scored = rows.join(F.broadcast(model), ["held", "dim", "code"]).groupBy("view", "cell", "held", "t").agg(F.sum("ll").alias("ll"))
    scored = scored.join(F.broadcast(prior), ["held", "t"])
    best = scored.groupBy("view", "cell", "held").agg(F.max_by("t", F.struct(F.round(F.col("ll") + F.col("lp"), 9), -F.col("t"))).alias("predicted"))
    return real.join(best, ["view", "cell", "held"]).groupBy("view", F.col("truth").alias("t"), "predicted").agg(F.sum("n").alias("n"))


def knn_cv(df: DataFrame, views: list[View], kinds: dict[str, str], k: int = 5, block: int = 1024) -> DataFrame:
    """view, id, t, predicted by the k nearest rows of the other folds. Expects id (of its own for every row), fold, raw columns and t.

    Numeric columns are scaled by their range and differ by squares, nominal ones by 0 or 1.
    Ties go to smaller ids, then to smaller classes.
    """
    rows, cells, said = _knn(df, views, kinds, k, block)
    key = [c for c in rows.columns if c not in ("id", "t")]
    return rows.join(cells.select(*key, "rep"), key).join(said, ["view", "rep"]).select("view", "id", "t", "predicted")


def knn_counts(df: DataFrame, views: list[View], kinds: dict[str, str], k: int = 5, block: int = 1024) -> DataFrame:
    """view, t, predicted, n: the predictions of knn_cv, counted."""
    _, cells, said = _knn(df, views, kinds, k, block)
    real = cells.select("view", "rep", F.explode("real").alias("x")).join(said, ["view", "rep"])
    return real.groupBy("view", F.col("x.t").alias("t"), "predicted").agg(F.sum("x.n").alias("n"))


def _knn(df: DataFrame, views: list[View], kinds: dict[str, str], k: int, block: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """The rows of every view (view, fold, its columns, id, t), its cells with a row's id as their name, and the class said for each cell.

    Rows of one fold that are alike in a view have the same neighbours, and of them only the k smallest ids can be neighbours. These rows, sorted along
    a curve that keeps near ones together, are cut into blocks of at most `block`. A row's k nearest in its own block bound its distances; it then meets
    the blocks whose box lies within its bound, and no others: all that are left out are farther away than k known neighbours.
    """
    dims = sorted({c for v in views for c in v})
    at = [[dims.index(c) for c in v] for v in views]
    number = [kinds[c] == "n" for c in dims]
    spans = df.agg(*[F.struct(F.min(c).alias("lo"), F.max(c).alias("hi")).alias(c) for c in dims if kinds[c] == "n"] or [F.lit(1).alias("_")]).first()
    named = []
    for i, c in enumerate(dims):
        if kinds[c] == "n":
            lo, hi = spans[c]
            x, none = (F.coalesce(((F.col(c) - lo) / (hi - lo)).cast("double"), F.lit(float("nan"))) if lo is not None and hi > lo else F.lit(0.0)), F.lit(0.0)
        else:
            x, none = F.coalesce(F.concat(F.lit("="), F.col(c).cast("string")), F.lit("")), F.lit("")
        named.append(F.when(F.col("view").isin([j for j, v in enumerate(at) if i in v]), x).otherwise(none).alias(f"c{i}"))
    rows = df.withColumn("view", F.explode(F.array(*[F.lit(j) for j in range(len(views))]))).select("view", F.col("fold").cast("int").alias("fold"), *named, F.col("id").cast("long").alias("id"), F.col("t").cast("int").alias("t"))
    key = ["view", "fold", *(f"c{i}" for i in range(len(dims)))]
    counts = rows.groupBy(*key, "t").agg(F.count(F.lit(1)).alias("n"), F.min("id").alias("least"))
    cells = counts.groupBy(*key).agg(F.min("least").alias("rep"), F.collect_list(F.struct("t", "n")).alias("real"))  # a struct a class
    least = rows.withColumn("r", F.row_number().over(Window.partitionBy(*key).orderBy("id"))).where(F.col("r") <= k)
    texts = [f"c{i}" for i, x in enumerate(number) if not x]
    kept = least.select("view", "fold", *key[2:], "id", "t", (F.col("r") == 1).alias("asks"), F.lit(0).cast("long").alias("z"))
    kept = kept.mapInArrow(_curve(at, number), kept.schema).persist()  # read for the ranges and for the blocks
    some = ["view", *texts, "z", "id"]
    blocks = kept.repartitionByRange(*some).sortWithinPartitions(*some).mapInArrow(_blocks(at, number, block), "view int, block long, box binary, rows binary").persist()  # read for the boxes, the questions and the answers
    boxes: dict[int, list] = {}
    for r in blocks.select("view", "block", "box").collect():  # one a block
        boxes.setdefault(r.view, []).append((r.block, bytes(r.box)))
    kept.unpersist()
    asks = blocks.mapInArrow(_questions(at, number, k, boxes), "view int, block long, unit long, asks binary").persist()  # read for the pairs that meet and for the answers
    met = asks.select(F.col("view").alias("view_"), F.col("block").alias("block_"), F.col("unit").alias("unit_")).distinct().join(blocks.select(F.col("view").alias("view_"), F.col("block").alias("block_"), "rows"), ["view_", "block_"])
    near = asks.groupBy("view", "block", "unit").cogroup(met.groupBy("view_", "block_", "unit_")).applyInArrow(_answers(at, number, k), "view int, rep long, d long, o_id long, o_t int")
    nearest = near.withColumn("r", F.row_number().over(Window.partitionBy("view", "rep").orderBy("d", "o_id"))).where(F.col("r") <= k)
    votes = nearest.groupBy("view", "rep", "o_t").agg(F.count(F.lit(1)).alias("n"))
    return rows, cells, votes.groupBy("view", "rep").agg(F.max_by("o_t", F.struct("n", -F.col("o_t"))).alias("predicted"))


#: A distance, in units of 1e-9, beyond all that occur.
_FAR = 1 << 40


def _curve(at: list[list[int]], number: list[bool]):
    """z: the place of a row's numeric columns on a curve through the view's space (their bits in turn)."""

    def run(batches):
        import numpy as np
        import pyarrow as pa

        for b in batches:
            view, z = b["view"].to_numpy(), np.zeros(b.num_rows, np.int64)
            for j in np.unique(view):
                own, on = [i for i in at[j] if number[i]][:60], view == j
                bits = min(30, 60 // max(1, len(own)))
                place = [(np.nan_to_num(b[f"c{i}"].to_numpy()[on], nan=0.0).clip(0, 1) * ((1 << bits) - 1)).astype(np.int64) for i in own]
                some = np.zeros(on.sum(), np.int64)
                for bit in reversed(range(bits)):
                    for x in place:
                        some = some << 1 | x >> bit & 1
                z[on] = some
            yield b.set_column(b.schema.get_field_index("z"), "z", pa.array(z))

    return run


def _blocks(at: list[list[int]], number: list[bool], block: int):
    """Runs of sorted rows of one view, each with its box: (least, greatest, any missing) of a numeric column, (least, greatest) of a nominal one."""

    def run(batches):
        import pickle

        import numpy as np
        import pyarrow as pa

        for b in batches:
            view = b["view"].to_numpy()
            ends = [*(np.flatnonzero(np.diff(view)) + 1), len(view)] if len(view) else []
            out, start = [], 0
            for end in ends:
                for part in np.array_split(np.arange(start, end), -(-(end - start) // block)):
                    one = pa.Table.from_batches([b.slice(part[0], len(part))])
                    j, box = int(view[start]), []
                    for i in at[j]:
                        x = one[f"c{i}"].to_numpy()
                        if number[i]:
                            real = x[~np.isnan(x)]
                            box.append((float(real.min()), float(real.max()), len(real) < len(x)) if len(real) else (float("nan"), float("nan"), True))
                        else:
                            box.append((min(x), max(x)))
                    fold = np.unique(one["fold"].to_numpy(), return_counts=True)[1]
                    sink = pa.BufferOutputStream()
                    with pa.ipc.new_stream(sink, one.schema) as to:
                        to.write_table(one)
                    out.append((j, one["id"][0].as_py(), pickle.dumps((box, len(part) - int(fold.max()))), sink.getvalue().to_pybytes()))
                start = end
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(x, y) for x, y in zip(zip(*out), (pa.int32(), pa.int64(), pa.binary(), pa.binary()))], ["view", "block", "box", "rows"])

    return run


def _gaps(x, box, far: bool = False):
    """The least (far: greatest) difference of values of one column from any value in a box."""
    import numpy as np

    if len(box) == 2:
        return ((x != box[0]) | (box[0] != box[1]) if far else (x < box[0]) | (x > box[1])).astype(float)
    lo, hi, missing = box
    if far:
        g = np.ones(len(x)) if missing else np.maximum(np.abs(x - lo), np.abs(x - hi)) ** 2
    else:
        g = np.maximum(np.maximum(lo - x, x - hi), 0.0) ** 2
    return np.where(np.isnan(g), 1.0, g)


def _nearest(ask, other, own: list[int], number: list[bool], k: int):
    """Place of the query, distance, id and t of the k nearest rows of the other folds, for every query; distances in units of 1e-9."""
    import numpy as np
    import pyarrow as pa
    import pyarrow.compute as pc

    other = other.take(pc.sort_indices(other["id"]))
    columns = []
    for i in own:
        a, b = ask[f"c{i}"], other[f"c{i}"]
        if not number[i]:
            both = pa.chunked_array([*a.chunks, *b.chunks]).combine_chunks().dictionary_encode().indices
            a, b = both[: len(ask)], both[len(ask) :]
        columns.append((a.to_numpy(zero_copy_only=False) if not number[i] else a.to_numpy(), b.to_numpy(zero_copy_only=False) if not number[i] else b.to_numpy(), number[i]))
    fold, folds, ids, t = ask["fold"].to_numpy(), other["fold"].to_numpy(), other["id"].to_numpy(), other["t"].to_numpy()
    m, out = len(ids), []
    for s in range(0, len(fold) if m else 0, 128):
        d = 0
        for x, y, numeric in columns:
            if numeric:
                g = (x[s : s + 128, None] - y) ** 2
                g[np.isnan(g)] = 1.0
            else:
                g = (x[s : s + 128, None] != y).astype(float)
            d = d + g
        d = np.rint(d * 1e9).astype(np.int64)
        d[fold[s : s + 128, None] == folds] = _FAR
        d = d * m + np.arange(m)
        best = np.partition(d, min(k, m) - 1, axis=1)[:, : min(k, m)]
        row, col = np.nonzero(best < _FAR * m)
        hit = best[row, col]
        out.append((row + s, hit // m, ids[hit % m], t[hit % m]))
    return [np.concatenate(x) for x in zip(*out)] if out else [np.zeros(0, np.int64)] * 4


def _read(data):
    import pyarrow as pa

    return pa.ipc.open_stream(data).read_all().combine_chunks()


def _questions(at: list[list[int]], number: list[bool], k: int, boxes: dict[int, list]):
    """Of every block the rows that ask, with their bounds, for each block whose box lies within a bound."""

    def run(batches):
        import pickle

        import numpy as np
        import pyarrow as pa

        known: dict[int, list] = {}
        for batch in batches:
            for view, block, box, data in zip(*(batch[c].to_pylist() for c in ("view", "block", "box", "rows"))):
                if view not in known:
                    known[view] = [(b, *pickle.loads(x)) for b, x in boxes[view]]
                every, own, one = known[view], at[view], _read(data)
                ask = one.filter(one["asks"])
                n = len(ask)
                if not n:
                    continue
                row, d, _, _ = _nearest(ask, one, own, number, k)
                bound = np.zeros(n, np.int64)
                np.maximum.at(bound, row, d)
                bound[np.bincount(row, minlength=n) < k] = _FAR
                x = [ask[f"c{i}"].to_numpy() if number[i] else np.array(ask[f"c{i}"].to_pylist(), object) for i in own]
                loose = np.flatnonzero(bound == _FAR)
                for _, other, least in every if len(loose) else ():
                    if least >= k:  # enough rows, whatever the row's fold
                        d = sum(_gaps(c[loose], g, True) for c, g in zip(x, other))
                        bound[loose] = np.minimum(bound[loose], np.rint(d * 1e9).astype(np.int64))
                most, out = bound.max(), []
                own_box = pickle.loads(box)[0]
                for i, (other, g, _) in enumerate(every):
                    if np.rint(sum(_between(p, q) for p, q in zip(own_box, g)) * 1e9) > most:
                        continue
                    on = np.rint(sum(_gaps(c, q) for c, q in zip(x, g)) * 1e9) <= bound
                    if on.any():
                        some = ask.append_column("bound", pa.array(bound)).filter(pa.array(on)).drop_columns(["t", "asks", "z", *(f"c{j}" for j in range(len(number)) if j not in own)])
                        sink = pa.BufferOutputStream()
                        with pa.ipc.new_stream(sink, some.schema) as to:
                            to.write_table(some)
                        out.append((view, other, block % 16, sink.getvalue().to_pybytes()))
                for i in range(0, len(out), 64):
                    yield pa.RecordBatch.from_arrays([pa.array(x, y) for x, y in zip(zip(*out[i : i + 64]), (pa.int32(), pa.int64(), pa.int64(), pa.binary()))], ["view", "block", "unit", "asks"])

    return run


def _between(a, b) -> float:
    """The least difference of any two values of two boxes."""
    if len(a) == 2:
        return float(a[1] < b[0] or b[1] < a[0])
    return 1.0 if a[0] != a[0] or b[0] != b[0] else max(b[0] - a[1], a[0] - b[1], 0.0) ** 2


def _answers(at: list[list[int]], number: list[bool], k: int):
    """The k nearest rows of one block, within their bounds, for those that ask it."""

    def run(asks, met):
        import numpy as np
        import pyarrow as pa

        view, out = met["view_"][0].as_py(), []
        other = _read(met["rows"][0].as_py())
        for data in asks["asks"].to_pylist():
            ask = _read(data)
            row, d, ids, t = _nearest(ask, other, at[view], number, k)
            on = d <= ask["bound"].to_numpy()[row]
            out.append((ask["id"].to_numpy()[row[on]], d[on], ids[on], t[on]))
        columns = [np.concatenate(x) for x in zip(*out)]
        return pa.table({"view": pa.array(np.full(len(columns[0]), view, np.int32)), "rep": columns[0], "d": columns[1], "o_id": columns[2], "o_t": pa.array(columns[3].astype(np.int32))})

    return run


def scores(predictions: DataFrame) -> DataFrame:
    """view, accuracy, macro F1 of predictions, counted in n or one a row."""
    c = predictions.groupBy("view", "t", "predicted").agg((F.sum("n") if "n" in predictions.columns else F.count(F.lit(1))).alias("n")).persist()  # a few rows, read twice
    acc = c.groupBy("view").agg((F.sum(F.when(F.col("t") == F.col("predicted"), F.col("n")).otherwise(0)) / F.sum("n")).alias("accuracy"))
    real = F.struct(F.col("t").alias("class"), F.col("n").alias("real"), F.lit(0).cast("long").alias("said"), F.when(F.col("t") == F.col("predicted"), F.col("n")).otherwise(F.lit(0).cast("long")).alias("tp"))
    said = F.struct(F.col("predicted").alias("class"), F.lit(0).cast("long").alias("real"), F.col("n").alias("said"), F.lit(0).cast("long").alias("tp"))
    sides = c.select("view", F.explode(F.array(real, said)).alias("x")).select("view", "x.*")
    f = sides.groupBy("view", "class").agg(F.sum("tp").alias("tp"), F.sum("real").alias("real"), F.sum("said").alias("said"))
    f1 = f.where("real > 0").groupBy("view").agg(F.avg(2 * F.col("tp") / (F.col("real") + F.col("said"))).alias("f1"))
    return acc.join(f1, "view")
