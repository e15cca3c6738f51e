"""narrowreal: bounded, low-precision reals on Spark - plane encoding and query operators on the planes."""
