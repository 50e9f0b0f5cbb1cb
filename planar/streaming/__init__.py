"""Standing forms of the operators over a stream of points."""
