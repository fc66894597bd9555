"""HDF5 files through h5py where it is installed; elsewhere group trees come from Parquet folders (``descriptors.flatten_groups``)."""

from __future__ import annotations


def available() -> bool:
    try:
        import h5py  # noqa: F401
    except ImportError:
        return False
    return True


def datasets(path: str) -> list[tuple[str, tuple[int, ...], str]]:
    """(group path, shape, type) of every dataset, gathered from the group headers."""
    import h5py

    out: list[tuple[str, tuple[int, ...], str]] = []
    with h5py.File(path, "r") as f:
        f.visititems(lambda name, x: out.append((f"/{name}", tuple(x.shape), str(x.dtype))) if isinstance(x, h5py.Dataset) else None)
    return out
