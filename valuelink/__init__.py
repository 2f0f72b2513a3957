"""Value-based data integration on Spark: inclusion dependencies, key hints, cross-references and duplicates."""
