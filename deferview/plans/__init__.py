"""Query trees: building, compiling, SQL lowering."""
