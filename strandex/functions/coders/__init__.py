"""Coders of sorted lists of numbers.

A coder turns the numbers of a block, all above `base`, into bytes and back. `plain` coders store the differences as they
are, so that a run is a stretch of ones; the others store differences less one. Run-aware coders can give the intervals of a
block without writing out what runs hold.
"""

from strandex.functions.coders.base import Coder
from strandex.functions.coders.bitwise import Delta, EliasFano, Gamma, Golomb, Interpolative, PartitionedEliasFano, Rice
from strandex.functions.coders.bytewise import HybridVByte, RunLength, VByte, VByteQuad
from strandex.functions.coders.frames import HybridFrame, NewPatchedFrame, OptPatchedFrame, PatchedFrame
from strandex.functions.coders.words import HybridWord, SimpleRunWord, Wah, Word9, Word9Plain, Word16

CODERS: dict[str, Coder] = {
    c.name: c
    for c in (
        VByte(), VByteQuad(), Word9(), Word9Plain(), Word16(), PatchedFrame(), NewPatchedFrame(), OptPatchedFrame(), Gamma(), Delta(), Golomb(), Rice(),
        Interpolative(), EliasFano(), PartitionedEliasFano(), Wah(), RunLength(), HybridVByte(), SimpleRunWord(), HybridWord(), HybridFrame(),
    )
}
#: The seven coders of the experiments.
MAIN = ("interpolative", "vbyte", "word9", "optpfd", "hybrid_vbyte", "hybrid_word", "hybrid_frame")
RUN_AWARE = ("hybrid_vbyte", "hybrid_word", "hybrid_frame")
