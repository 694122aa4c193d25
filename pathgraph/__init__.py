"""Path-pattern queries over relations seen as labeled directed multigraphs, as PySpark DataFrame plans."""
