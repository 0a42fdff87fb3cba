"""Column functions: hashes and regions, object ids, texts and URLs."""
