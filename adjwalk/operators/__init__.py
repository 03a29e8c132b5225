"""The methods: from units and sequences through gap graphs, flows and walks to scores and measures."""
