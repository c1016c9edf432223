"""contrast_lattice: Spark-native mining of attribute combinations that separate two groups."""

__version__ = "0.1.0"
