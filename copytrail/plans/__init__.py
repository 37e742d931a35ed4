"""Rules, their rewriting, and the engines that evaluate them."""
