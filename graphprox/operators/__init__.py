"""The methods: expansion, flows, cut trees, top-k, skyline, metric and relational operators."""
