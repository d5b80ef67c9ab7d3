"""One thread for numpy's linear algebra: the driver's matrices are small, and waiting threads cost more than they give."""

from __future__ import annotations

import ctypes
import glob
import os

import numpy as np


def one_thread() -> bool:
    """Asks the OpenBLAS that numpy brings along for one thread; False where numpy brings none."""
    folder = os.path.join(os.path.dirname(os.path.dirname(np.__file__)), "numpy.libs")
    for path in glob.glob(os.path.join(folder, "*openblas*")):
        try:
            lib = ctypes.CDLL(path)
        except OSError:
            continue
        for name in ("scipy_openblas_set_num_threads64_", "openblas_set_num_threads64_", "openblas_set_num_threads"):
            if hasattr(lib, name):
                getattr(lib, name)(ctypes.c_int(1))
                return True
    return False
