"""Problems for the engines: the Steiner tree in graphs, knapsack, Sudoku, routing, covering, assignment, clique."""
