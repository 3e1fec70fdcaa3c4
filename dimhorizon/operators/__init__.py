"""The methods: exact evaluation, filters, the tree method, the pair method and the affect-set baseline."""
