"""edgejoin: exact labelled-subgraph matching as DataFrame joins."""
