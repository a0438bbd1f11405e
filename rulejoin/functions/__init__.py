"""Column functions: elements, measures, filters, element order, and their SQL names."""
