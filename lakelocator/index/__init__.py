"""The index: postings, segments of blocks, the segment directory, build, refresh and lookup."""
