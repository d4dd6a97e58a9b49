"""Methods to compare with: neighbour links, sampled entropy, weight propagation, and plain anchors."""
