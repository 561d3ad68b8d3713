"""The exact methods the engine is compared with. All return (rnk, pos, code)
for one range, under the same order: code descending, then position."""
