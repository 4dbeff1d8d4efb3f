"""Relational operators that Spark lacks, as compositions of those it has."""
