"""Column functions: text preparation, hashing, bitmaps."""
