"""Column functions: alphabets, packing, hashes, closed formulas."""
