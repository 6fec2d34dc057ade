"""Calibrated noise for vectors, in any of three norms."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from perturblearn.functions import keyed
from perturblearn.functions import vectors as V


def laplace(vec: Column, scale: Column | float, *key: Column | str | int, mode: str = "keyed") -> Column:
    """`vec` with independent Laplace noise in each dimension. `rand` mode is for simulations only: a task that runs
    again would draw anew, which is a second use of the budget."""
    if mode == "keyed":
        return F.zip_with(vec, keyed.uniforms(F.size(vec), *key), lambda x, u: x + keyed.laplace_of(u) * scale)
    if mode == "rand":
        return F.transform(vec, lambda x: x + keyed.laplace_of(F.rand()) * scale)
    raise ValueError(f"unknown mode {mode}")


def laplace_vector(d: Column | int, scale: Column | float, *key: Column | str | int) -> Column:
    return F.transform(keyed.uniforms(F.lit(d) if isinstance(d, int) else d, *key), lambda u: keyed.laplace_of(u) * scale)


def norm_ball(vec: Column, scale: Column | float, *key: Column | str | int, norm: str = "l2") -> Column:
    """`vec` with noise of density proportional to exp(-|N| / scale) in the given norm: a radius that is the sum of d
    exponentials, and a direction that is uniform on the norm's sphere (for l2) or on the faces of its cube (linf)."""
    d = F.size(vec)
    radius = V.total(F.transform(keyed.uniforms(d, *key, "radius"), keyed.exponential_of)) * scale
    if norm == "l1":
        return laplace(vec, scale, *key)
    if norm == "l2":
        way = F.zip_with(keyed.uniforms(d, *key, "first"), keyed.uniforms(d, *key, "second"), keyed.normal_of)
        made = lambda w: V.let(F.struct(radius.alias("r"), V.norm(w, "l2").alias("length")), lambda s: F.zip_with(vec, w, lambda x, g: x + s["r"] * g / s["length"]))
        return V.let(way, made)
    if norm == "linf":
        face = F.floor(keyed.uniform(*key, "face") * d) + 1
        side = F.transform(keyed.uniforms(d, *key, "side"), lambda u: 2 * u - 1)
        cube = lambda at: F.transform(side, lambda s, i: F.when(i + 1 == at, F.signum(s)).otherwise(s))
        return V.let(F.struct(radius.alias("r"), face.alias("face")), lambda one: F.zip_with(vec, cube(one["face"]), lambda x, s: x + one["r"] * s))
    raise ValueError(f"unknown norm {norm}")


def rounded(vec: Column, grid: float) -> Column:
    """Coarse values hide the low-order bits that a textbook Laplace draw leaks."""
    return F.transform(vec, lambda x: F.round(x / grid) * grid)


def _opened(path: str):
    """File system and path of a location, a URI or a local path."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(path) if "://" in path else (fs.LocalFileSystem(), path)


def write_secret(path: str, secret: bytes) -> None:
    """Writes a secret where workers will read it, a URI of a shared folder or a local path."""
    system, at = _opened(path)
    system.create_dir(at.rsplit("/", 1)[0], recursive=True)
    with system.open_output_stream(at) as out:
        out.write(secret)


def from_secret_file(df: DataFrame, vec: str, scale: float, path: str, key_cols: list[str], pub_id: str) -> DataFrame:
    """`df` with Laplace noise on `vec`, keyed by a secret that each worker reads from its own file: it is in no plan,
    table or log. Eight draws a keyed digest, an Arrow batch at a time. Null keys are refused."""
    import hashlib

    place = df.columns.index(vec)
    name = len(pub_id.encode()).to_bytes(4, "big") + pub_id.encode()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, at = _opened(path)
        with system.open_input_stream(at) as file:
            secret = file.read()
        keyed_ = hashlib.blake2b(name, key=hashlib.sha512(secret).digest())
        for batch in batches:
            if any(batch.column(c).null_count for c in key_cols):
                raise ValueError("a record without a key cannot be given noise")
            values = batch.column(vec)
            sizes = np.diff(values.offsets.to_numpy())
            digests = []
            for parts, size in zip(zip(*(batch.column(c).cast(pa.string()).to_pylist() for c in key_cols), strict=True), sizes.tolist(), strict=True):
                own = keyed_.copy()
                for p in parts:
                    own.update(len(p.encode()).to_bytes(4, "big") + p.encode())
                for block in range(-(-size // 8)):
                    one = own.copy()
                    one.update(block.to_bytes(4, "big"))
                    digests.append(one.digest())
            words = np.frombuffer(b"".join(digests), "<u8")
            held = np.repeat(-(-sizes // 8) * 8, 1)
            first = np.repeat(np.cumsum(held) - held, sizes) + np.arange(sizes.sum()) - np.repeat(np.cumsum(sizes) - sizes, sizes)
            u = ((words[first] >> np.uint64(12)).astype(np.float64) + 0.5) / float(1 << 52)
            noisy = values.flatten().to_numpy(zero_copy_only=False) - np.sign(u - 0.5) * np.log(1 - 2 * np.abs(u - 0.5)) * scale
            cols = list(batch.columns)
            cols[place] = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(sizes)]), pa.int32()), pa.array(noisy, pa.float64())).cast(batch.schema.field(place).type)
            yield pa.RecordBatch.from_arrays(cols, schema=batch.schema)

    return df.mapInArrow(run, df.schema)
