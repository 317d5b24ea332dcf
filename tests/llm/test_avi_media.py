"""Motion-JPEG files that write_avi did not write."""

import struct

from cubeblocks.llm import avi, media_columns


def chunk(name, body):
    return name + struct.pack("<I", len(body)) + body + b"\0" * (len(body) % 2)


def frame(coded):
    """An 8 x 8 grey frame without Huffman tables."""
    seg = lambda m, b: struct.pack(">BBH", 255, m, len(b) + 2) + b
    return b"\xff\xd8" + seg(0xDB, b"\0" + b"\x08" * 64) + seg(0xC0, struct.pack(">BHHB", 8, 8, 8, 1) + b"\x01\x11\0") + seg(0xDA, b"\x01\x01\0\0\x3f\0") + coded + b"\xff\xd9"


def test_frames_of_other_writers():
    grey, light = frame(bytes([0b00101011])), frame(bytes([0b10010110, 0b10111111]))  # DC 0 and 5, then the end of the block
    avih = chunk(b"avih", struct.pack("<14I", 40000, 0, 0, 0, 5, 0, 1, 0, 8, 8, 0, 0, 0, 0))
    strh = chunk(b"strh", struct.pack("<4s4sIHHIIIIIIIIhhhh", b"vids", b"MJPG", 0, 0, 0, 0, 1, 25, 0, 5, 0, 0, 0, 0, 0, 8, 8))
    head = chunk(b"LIST", b"hdrl" + avih + chunk(b"LIST", b"strl" + strh))
    movi = chunk(b"LIST", b"movi" + chunk(b"00dc", grey) + chunk(b"00dc", b"") + chunk(b"00dc", b"\xff\xd8broken"))
    later = chunk(b"RIFF", b"AVIX" + chunk(b"LIST", b"movi" + chunk(b"00dc", light) + chunk(b"00dc", b"")))
    found = avi.Avi(chunk(b"RIFF", b"AVI " + head + movi) + later)
    assert found.luma()[:, 0].tolist() == [128, 128, 128, 133, 133]
    assert found.undecoded == [2]
    clips = media_columns.clips_of(found)
    assert sum(c["n_frames"] for c in clips) == 5 and sum(c["undecoded"] for c in clips) == 1


def test_usual_tables():
    assert [len(avi.USUAL[k]) for k in (0, 1, 16, 17)] == [12, 12, 162, 162]
    want = {0, 0xF0, *(r << 4 | n for r in range(16) for n in range(1, 11))}
    assert set(avi.USUAL[16].values()) == want == set(avi.USUAL[17].values())
