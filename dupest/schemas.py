"""Schemas of blocks, change logs and samples."""

BLOCKS = "file_id long, block_no long, size long, fp long"
CHANGE_LOG = "seq long, op string, file_id long, block_no long, size long, fp long, is_data boolean"
SAMPLE_LOC = "file_id long, block_no long, size long, fp long"
