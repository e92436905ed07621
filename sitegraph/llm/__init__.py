"""Training-data operators (see the README). Nothing else in the library imports this subpackage."""
