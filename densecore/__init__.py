"""Dense subgraphs of changing graphs on Spark DataFrames.

Subpackages are imported where they are used; importing the package itself starts nothing.
"""

__version__ = "0.1.0"
