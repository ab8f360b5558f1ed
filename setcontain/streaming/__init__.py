"""Sets over streams: windows of sets, containment against static rules and against another stream."""
