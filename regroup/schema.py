"""Contracts between modules, as DDL."""

STRIPES = "object_id string, stripe_no int, base_offset bigint, payload binary"
CHUNK_META = "object_id string, stripe_no int, stripe_chunk int, in_stripe int, byte_off bigint, byte_len int, fp string, features array<bigint>, sf array<bigint>"
MOVED = "object_id string, out_no bigint, out_off bigint, payload binary"
#: kind is frame, recipe or delta; part numbers the frames or recipe segments of an object; raw_start is a frame's first byte.
PACKS = "object_id string, kind string, part bigint, raw_start bigint, codec string, raw_len bigint, comp_len bigint, blob binary"
