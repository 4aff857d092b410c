"""What the media codec costs: no threads beside its own, and codes by table."""

import os
import subprocess
import sys

import numpy as np

from detour.llm import jpeg


def test_one_core_is_used():
    code = """
import time
import numpy as np
from detour.llm import jpeg
streams = [jpeg.encode_payload(np.random.default_rng(k).integers(0, 256, 64 * 1500, np.uint8).tobytes()) for k in range(4)]
decoders = [jpeg.Decoder(s) for s in streams]
decoders[0].planes()
wall, cpu = time.perf_counter(), time.process_time()
for _ in range(20):
    for d in decoders:
        d.planes()
print((time.process_time() - cpu) / (time.perf_counter() - wall))
"""
    env = os.environ | {"OMP_NUM_THREADS": "4", "OPENBLAS_NUM_THREADS": "4"}
    out = subprocess.run([sys.executable, "-c", code], env=env, cwd=os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__)))), capture_output=True, text=True, check=True).stdout
    assert float(out) < 1.3


def test_products_in_pieces_and_all_differences():
    x = np.random.default_rng(0).integers(-128, 128, (1000, 64)).astype(np.float32)
    assert np.allclose(jpeg._inverse(x), x @ jpeg.IDCT, atol=1e-3)
    values = [v for a in range(-128, 128) for v in (a, 127, a, -128)]
    piece = jpeg._dc_scan(values).replace(b"\xff\x00", b"\xff")
    diffs = jpeg.Decoder._dc_differences(piece, len(values), jpeg._huffman(*jpeg._DC_TABLE))
    assert np.cumsum(diffs).tolist() == values
