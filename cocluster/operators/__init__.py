"""The methods: matrix, density, growth, partition, merge, tree, labels, measures."""
