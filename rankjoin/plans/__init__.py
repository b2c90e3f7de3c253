"""Query shapes: hypergraphs, SQL in, SQL out."""
