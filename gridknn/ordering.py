"""Point sets laid out in blocks: grid order, natural order, or packed pages; and their tables of boxes.

A layout decides each row's sort key and how a block is cut into sub-blocks with boxes.  Rows are shuffled by key range and packed to
one row a block; the packed table is materialised before anything refers to its block numbers.
"""

from __future__ import annotations

import json
import uuid
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridknn.arrow import lists, matrix
from gridknn.grid import GridSpec
from gridknn.kernel import Block, distinct, ends_boxes, mbr_boxes, sub_blocks
from gridknn.packing import PackTree, bucket_order
from gridknn.plans.materialise import checkpoint_root, checkpointed, folder_of, hadoop_path
from gridknn.rotation import AxisScale, Rotation

BODY = ("ids", "vec", "starts", "sub")
#: Where a block's body lies: a file below the folder of its table, first byte, and bytes of each part.
PLACED = "block_id bigint, n bigint, alpha int, lo array<double>, hi array<double>, file string, at bigint, sizes array<bigint>"
PACKED = "block_id bigint, n bigint, alpha int, lo array<double>, hi array<double>, ids binary, vec binary, starts binary, sub binary"


@dataclass(frozen=True)
class Layout:
    """How rows become blocks.  ``kind``: "grid", "natural" (hash order) or "packed" (a tree of pages)."""

    kind: str
    d: int
    rotation: Rotation
    scale: AxisScale
    rows_per_block: int
    sub_rows: int
    grid: GridSpec | None = None
    box: str = "mbr"
    key_axes: int | None = None
    tree: PackTree | None = None
    packing: str = "longest_axis"

    def turn(self, x: np.ndarray) -> np.ndarray:
        """Rows in the rotated, scaled space; computed where they are needed, never sent."""
        if self.rotation.kind == "none" and self.scale.factor == 1.0 and not self.scale.shift.any():
            return x
        return self.scale.apply(self.rotation.apply(x))

    def keys(self, rot: np.ndarray) -> list[bytes]:
        if self.kind == "grid":
            return self.grid.key(self.grid.cells(rot), self.key_axes)
        if self.kind == "packed":
            return [int(x).to_bytes(4, "big") for x in self.tree.route(rot)]
        return [b""] * len(rot)

    def cut(self, rot: np.ndarray) -> tuple[np.ndarray, np.ndarray, tuple]:
        """Order of a block's rows, starts of its sub-blocks, and their boxes."""
        if self.kind == "packed":
            order, starts = bucket_order(rot, self.sub_rows, self.packing)
            return order, starts, mbr_boxes(rot[order], starts)
        starts = sub_blocks(len(rot), self.sub_rows)
        ends = self.kind == "grid" and self.box == "ends" and self.key_axes is None
        return np.arange(len(rot)), starts, ends_boxes(rot, starts, self.grid) if ends else mbr_boxes(rot, starts)


@dataclass
class PreparedSet:
    """Packed blocks, their layout, and counts.  ``group`` columns, if any, part the blocks."""

    blocks: DataFrame
    layout: Layout
    rows: int
    group: list[str] = field(default_factory=list)
    _boxes: DataFrame | None = None
    folder: str | None = None  # of the bodies, where tasks can open them by place; the boxes then name each one's place

    @property
    def boxes(self) -> DataFrame:
        """The table of boxes, written apart at first use, so that the blocks are not read for it again."""
        if self._boxes is None:
            self._boxes = checkpointed(self.blocks.select("block_id", "n", "alpha", "lo", "hi", *self.group))
        return self._boxes

    @cached_property
    def n_blocks(self) -> int:
        return self.boxes.count()

    def save(self, path: str) -> None:
        """Blocks as Parquet, sorted as they are, and rotation, scale and grid as JSON beside them."""
        spark, lay = self.blocks.sparkSession, self.layout
        self.blocks.write.mode("overwrite").parquet(f"{path}/blocks")
        meta = {
            "kind": lay.kind, "d": lay.d, "rows": self.rows, "rows_per_block": lay.rows_per_block, "sub_rows": lay.sub_rows, "box": lay.box, "key_axes": lay.key_axes, "group": self.group,
            "rotation": [lay.rotation.mean.tolist(), lay.rotation.axes.tolist(), lay.rotation.variances.tolist(), lay.rotation.kind],
            "scale": [lay.scale.shift.tolist(), lay.scale.factor, lay.scale.extent.tolist()], "grid": lay.grid.to_json() if lay.grid else None,
        }
        spark.createDataFrame([(json.dumps(meta),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/meta")

    @staticmethod
    def load(spark: SparkSession, path: str) -> PreparedSet:
        text = spark.read.text(f"{path}/meta").first()[0]
        m = json.loads(text)
        return PreparedSet(spark.read.parquet(f"{path}/blocks"), layout_from(text), m["rows"], m["group"])


def layout_from(text: str) -> Layout:
    """The layout of a saved set from its JSON."""
    m = json.loads(text)
    mean, axes, variances, kind = m["rotation"]
    shift, factor, extent = m["scale"]
    grid = GridSpec(tuple(np.array(e) for e in json.loads(m["grid"]))) if m["grid"] else None
    return Layout(
        m["kind"], m["d"], Rotation(np.array(mean), np.array(axes), np.array(variances), kind), AxisScale(np.array(shift), factor, np.array(extent)),
        m["rows_per_block"], m["sub_rows"], grid, m["box"], m["key_axes"],
    )


def prepare(df: DataFrame, n: int, layout: Layout, group: list[str] | None = None) -> PreparedSet:
    """Rotate, find cells, sort by key range and pack ``df`` (id, vec and group columns)."""
    d, group = layout.d, group or []
    fields = {f.name: f for f in df.schema.fields}
    kinds = ", ".join(f"{g} {fields[g].dataType.simpleString()}" for g in group)

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = matrix(batch.column(1), d)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(layout.keys(layout.turn(x)), pa.binary())], names=[*batch.schema.names, "key"])

    keyed = df.select("id", "vec", *group).mapInArrow(place, f"id bigint, vec array<double>{', ' + kinds if group else ''}, key binary")
    # Whole blocks, and enough of them for every core.
    parts = max(1, min(-(-n // layout.rows_per_block), max(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), n // (layout.rows_per_block * 64))))
    order = [*group, "key", "id"] if layout.kind != "natural" else [*group, F.xxhash64("id"), "id"]
    ranged = keyed.repartitionByRange(parts, *order).sortWithinPartitions(*order)

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, seq = TaskContext.get().partitionId(), 0
        held: list[pa.RecordBatch] = []

        def close(table: pa.Table) -> Iterator[pa.RecordBatch]:
            nonlocal seq
            b = table.combine_chunks().to_batches()[0]
            vec = matrix(b.column(1), d)
            rot = layout.turn(vec)
            o, starts, (lo, hi, alpha) = layout.cut(rot)
            whole = _whole(layout, rot[o])
            cols = [
                pa.array([(part << 32) + seq], pa.int64()), pa.array([len(o)], pa.int64()), pa.array([int(whole[2])], pa.int32()), lists(whole[0][None]), lists(whole[1][None]),
                *(pa.array([v.tobytes()], pa.binary()) for v in (b.column(0).to_numpy()[o], vec[o], starts.astype(np.int64), np.concatenate([lo.ravel(), hi.ravel(), alpha.astype(float)]))),
            ]
            seq += 1
            yield pa.RecordBatch.from_arrays([*cols, *(b.column(b.schema.get_field_index(g)).slice(0, 1) for g in group)], names=[c.split()[0] for c in PACKED.split(", ")] + group)

        def runs(batch: pa.RecordBatch) -> list[pa.RecordBatch]:
            """Slices of one group value, and for packed pages of one leaf."""
            marks = [*group, *(["key"] if layout.kind == "packed" else [])]
            if not marks or not batch.num_rows:
                return [batch]
            values = [*zip(*(batch.column(batch.schema.get_field_index(m)).to_pylist() for m in marks), strict=True)]
            cuts = [0, *(i for i in range(1, len(values)) if values[i] != values[i - 1]), len(values)]
            return [batch.slice(a, b - a) for a, b in zip(cuts, cuts[1:], strict=False)]

        marks = [*group, *(["key"] if layout.kind == "packed" else [])]
        value = lambda b, at: tuple(b.column(b.schema.get_field_index(m))[at].as_py() for m in marks)
        size = 0
        for batch in batches:
            for run in runs(batch):
                at = 0
                while at < run.num_rows:
                    if held and value(held[-1], 0) != value(run, at):
                        yield from close(pa.Table.from_batches(held))
                        held, size = [], 0
                    take = min(run.num_rows - at, layout.rows_per_block - size)
                    held.append(run.slice(at, take))
                    at, size = at + take, size + take
                    if size == layout.rows_per_block:
                        yield from close(pa.Table.from_batches(held))
                        held, size = [], 0
        if held:
            yield from close(pa.Table.from_batches(held))

    fields = ", " + kinds if group else ""
    root = checkpoint_root(df.sparkSession)
    if not can_open(root):
        return PreparedSet(checkpointed(ranged.mapInArrow(pack, PACKED + fields)), layout, n, group)
    made = f"{root}/blocks-{uuid.uuid4().hex}"

    def place_bodies(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from _store(pack(batches), made)

    table = checkpointed(ranged.mapInArrow(place_bodies, PLACED + fields))
    # The bodies lie in the folder of their table's checkpoint, so that they go with it.
    folder = f"{folder_of(table)}/bodies"
    files, target = hadoop_path(df.sparkSession, folder)
    files.mkdirs(target)
    source = hadoop_path(df.sparkSession, made)[1]
    if files.exists(source):
        files.delete(target, True)
        if not files.rename(source, target):
            raise OSError(f"{made} could not be moved to {folder}")

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shelf = Shelf(folder)
        for batch in batches:
            for i in range(batch.num_rows):
                row = batch.slice(i, 1)
                body = shelf.body(*(row.column(row.schema.get_field_index(c))[0].as_py() for c in ("file", "at", "sizes")))
                body["vec"] = _numbers(body["vec"], body["ids"], d).tobytes()
                yield pa.RecordBatch.from_arrays([*row.columns[:5], *(pa.array([body[c]], pa.binary()) for c in BODY), *row.columns[8:]], names=[*row.schema.names[:5], *BODY, *row.schema.names[8:]])

    return PreparedSet(table.mapInArrow(read, PACKED + fields), layout, n, group, table, folder)


def can_open(path: str) -> bool:
    """Whether tasks can open files in a folder by themselves."""
    try:
        _files(path)
    except (OSError, ValueError, NotImplementedError):
        return False
    return True


def _files(path: str) -> tuple:
    from pyarrow import fs

    local = path.removeprefix("file:") if path.startswith("file:") else path
    return fs.FileSystem.from_uri(path) if "://" in local else (fs.LocalFileSystem(), "/" + local.lstrip("/"))


def _store(packed: Iterator[pa.RecordBatch], folder: str) -> Iterator[pa.RecordBatch]:
    """Write the bodies of packed blocks to a file of this task's own and pass on their places.  Vectors of whole numbers of 32 bits are written as such."""
    out, name, at = None, f"{uuid.uuid4().hex}.bin", 0
    try:
        for batch in packed:
            if out is None:
                files, base = _files(folder)
                files.create_dir(base, recursive=True)
                out = files.open_output_stream(f"{base}/{name}")
            body = {c: batch.column(5 + i)[0].as_py() for i, c in enumerate(BODY)}
            vec = np.frombuffer(body["vec"])
            if np.abs(vec).max(initial=0) < 2**31 and (short := vec.astype(np.int32)).astype(float).tobytes() == body["vec"]:
                body["vec"] = short.tobytes()
            sizes = [len(body[c]) for c in BODY]
            out.write(b"".join(body[c] for c in BODY))
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], pa.array([name]), pa.array([at], pa.int64()), pa.array([sizes], pa.list_(pa.int64())), *batch.columns[9:]], names=[*batch.schema.names[:5], "file", "at", "sizes", *batch.schema.names[9:]])
            at += sum(sizes)
    finally:
        if out is not None:
            out.close()


def _numbers(vec: bytes, ids: bytes, d: int) -> np.ndarray:
    return np.frombuffer(vec, np.int32 if len(vec) * 2 == len(ids) * d else np.float64).astype(float, copy=False)


class Shelf:
    """The bodies of a set's blocks, opened by place; the last ones read are kept, up to a number of bytes."""

    def __init__(self, folder: str, layout: Layout | None = None, kept_bytes: int = 0, copies: int | None = None):
        """``copies``: so many rows of equal coordinates, those of the smallest ids, are all that is wanted of a block."""
        self.files, self.base = _files(folder)
        self.copies, self.plain = copies, set()
        self.layout, self.room, self.open, self.kept = layout, kept_bytes, {}, {}

    def body(self, file: str, at: int, sizes: list[int]) -> dict:
        if file not in self.open:
            if len(self.open) >= 64:
                self.open.pop(next(iter(self.open))).close()
            self.open[file] = self.files.open_input_file(f"{self.base}/{file}")
        raw, ends = self.open[file].read_at(int(sum(sizes)), int(at)), np.cumsum([0, *sizes])
        return {c: raw[a:b] for c, a, b in zip(BODY, ends, ends[1:], strict=False)}

    def block(self, key: int, file: str, at: int, sizes: list[int]) -> Block:
        if (found := self.kept.pop(key, None)) is None:
            row = self.body(file, at, sizes)
            found = unpack(row | {"vec": _numbers(row["vec"], row["ids"], self.layout.d)}, self.layout)
            if self.copies is not None and key not in self.plain:
                found = distinct(found, self.copies)
                if found.first is None:
                    self.plain.add(key)
            self.room -= found.vec.nbytes + found.rot.nbytes
        self.kept[key] = found  # the last used stands last
        while self.room < 0 and len(self.kept) > 1:
            gone = self.kept.pop(next(iter(self.kept)))
            self.room += gone.vec.nbytes + gone.rot.nbytes
        return found


def _whole(layout: Layout, rot: np.ndarray) -> tuple[np.ndarray, np.ndarray, int]:
    starts = np.array([0, len(rot)])
    ends = layout.kind == "grid" and layout.box == "ends" and layout.key_axes is None
    lo, hi, alpha = ends_boxes(rot, starts, layout.grid) if ends else mbr_boxes(rot, starts)
    return lo[0], hi[0], int(alpha[0])


def unpack(row: dict, layout: Layout) -> Block:
    """A packed row, with its columns ids, vec, starts, sub, as a kernel block."""
    starts, d = np.frombuffer(row["starts"], np.int64), layout.d
    m, sub, vec = len(starts) - 1, np.frombuffer(row["sub"]), np.frombuffer(row["vec"]).reshape(-1, d)
    return Block(
        np.frombuffer(row["ids"], np.int64), vec, layout.turn(vec), starts,
        sub[: m * d].reshape(m, d), sub[m * d : 2 * m * d].reshape(m, d), sub[2 * m * d :].astype(np.int64),
    )
